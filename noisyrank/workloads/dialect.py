"""SQL that Spark and DuckDB read alike, with macros where their spellings differ."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from noisyrank.plans.scratch import Stored

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

# name: (Spark, DuckDB); {0}, {1}... are the arguments.
MACROS = {
    "num": ("cast(conv(substr(md5({0}), 1, 6), 16, 10) as bigint)", "cast('0x' || substr(md5({0}), 1, 6) as bigint)"),
    "div": ("(({0}) div ({1}))", "(({0}) // ({1}))"),
    "str": ("cast({0} as string)", "cast({0} as varchar)"),
    "letters": ("explode(split(lower({0}), '[^a-z]+'))", "unnest(string_split_regex(lower({0}), '[^a-z]+'))"),
    "words": ("filter(split(trim(regexp_replace(lower({0}), '[^a-z0-9]+', ' ')), ' '), w -> w <> '')", "list_filter(string_split(trim(regexp_replace(lower({0}), '[^a-z0-9]+', ' ', 'g')), ' '), lambda w: w <> '')"),
    "grams": (
        "CASE WHEN length({0}) <= 3 THEN filter(array({0}), g -> g <> '') ELSE array_sort(array_distinct(transform(sequence(1, length({0}) - 2), i -> substr({0}, i, 3)))) END",
        "CASE WHEN length({0}) <= 3 THEN list_filter([{0}], lambda g: g <> '') ELSE list_sort(list_distinct(list_transform(range(1, length({0}) - 1), lambda i: substr({0}, i, 3)))) END",
    ),
    "initials": ("array_join(transform({0}, w -> left(w, 1)), '')", "array_to_string(list_transform({0}, lambda w: w[1:1]), '')"),
    "initial_set": ("array_sort(array_distinct(transform({0}, w -> left(w, 1))))", "list_sort(list_distinct(list_transform({0}, lambda w: w[1:1])))"),
    "distinct": ("array_sort(array_distinct({0}))", "list_sort(list_distinct({0}))"),
    "without": ("array_sort(array_except({0}, array({1})))", "list_sort(list_distinct(list_filter({0}, lambda w: NOT list_contains([{1}], w))))"),
    "last": ("try_element_at({0}, -1)", "{0}[-1]"),
    "size": ("size({0})", "len({0})"),
    "shared": ("size(array_intersect({0}, {1}))", "len(list_intersect({0}, {1}))"),
    "collect": ("collect_list({0})", "list({0})"),
    "gather": ("array_sort(collect_list({0}))", "list_sort(list_filter(list({0}), lambda x: x IS NOT NULL))"),
    "noself": ("array_sort(array_distinct(filter({0}, x -> x <> {1})))", "list_sort(list_distinct(list_filter({0}, lambda x: x <> {1})))"),
    "unnest": ("explode({0})", "unnest({0})"),
    "plus_days": ("date_add(DATE '{0}', cast({1} as int))", "(DATE '{0}' + cast({1} as integer))"),
    "day": ("cast({0} as date)", "cast({0} as date)"),
    "host": ("parse_url({0}, 'HOST')", "regexp_extract({0}, '^[a-z]+://([^/?#:]+)', 1)"),
    "title": ("regexp_extract({0}, '<title>([^<]*)</title>', 1)", "regexp_extract({0}, '<title>([^<]*)</title>', 1)"),
    "rx": ("regexp_replace({0}, {1}, {2})", "regexp_replace({0}, {1}, {2}, 'g')"),
    "double": ("cast({0} as double)", "cast({0} as double)"),
    "log2": ("log2({0})", "log2({0})"),
}
_CALL = re.compile(r"@(\w+)\(")


def render(sql: str, duck: bool) -> str:
    """Replace @name(a; b) by its spelling. Arguments are split at semicolons and may hold macros."""
    while m := _CALL.search(sql):
        depth, at, args, start = 1, m.end(), [], m.end()
        while depth:
            ch = sql[at]
            depth += (ch == "(") - (ch == ")")
            if (ch == ";" and depth == 1) or not depth:
                args.append(sql[start:at].strip())
                start = at + 1
            at += 1
        args = [render(a, duck) for a in args]
        text = MACROS[m[1]][duck]
        for i, a in enumerate(args):
            text = text.replace("{%d}" % i, a)
        sql = sql[: m.start()] + text + sql[at:]
    return sql


class Views:
    """Named views as SQL over the tables and each other, for both engines."""

    def __init__(self, kept: tuple[str, ...] = ()) -> None:
        self.sql: dict[str, str] = {}
        self.kept = kept
        self._stored: dict[tuple[str, str, str], Stored] = {}

    def add(self, name: str, sql: str) -> None:
        self.sql[name] = sql

    def needs(self, sql: str) -> list[str]:
        """Views that sql reads, those first on which others stand."""
        out: list[str] = []
        for name in re.findall(r"\{(\w+)\}", sql):
            if name in self.sql:
                for n in [*self.needs(self.sql[name]), name]:
                    if n not in out:
                        out.append(n)
        return out

    def frame(self, spark: SparkSession, sf_dir: str, sql: str, **extra: DataFrame) -> DataFrame:
        """The SQL's rows in Spark."""
        got: dict[str, DataFrame] = dict(extra)

        def one(text: str) -> DataFrame:
            names = set(re.findall(r"\{(\w+)\}", text))
            for n in names:
                if n in got:
                    continue
                if n in self.kept:
                    where = (spark.sparkContext.applicationId, sf_dir, n)
                    if where not in self._stored:
                        self._stored[where] = Stored(one(self.sql[n]), n)
                    got[n] = spark.read.schema(self._stored[where].df.schema).parquet(self._stored[where].path)
                else:
                    got[n] = one(self.sql[n]) if n in self.sql else spark.read.parquet(f"{sf_dir}/{n}.parquet")
            return spark.sql(render(text, False), **{n: got[n] for n in names})

        return one(sql)

    def duck(self, sql: str) -> str:
        """One DuckDB statement with the views as common tables; WITH RECURSIVE, in case sql is."""
        parts = [f"{n} AS MATERIALIZED (\n{self.sql[n]}\n)" for n in self.needs(sql)]
        body = sql.strip()
        if m := re.match(r"WITH\s+(RECURSIVE\s+)?", body):
            body = body[m.end() :]
            text = "WITH RECURSIVE " + ",\n".join([*parts, body])
        else:
            text = ("WITH RECURSIVE " + ",\n".join(parts) + "\n" if parts else "") + body
        return re.sub(r"\{(\w+)\}", r"\1", render(text, True))
