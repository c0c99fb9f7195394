"""What goes in: mentions with an id, a weight and fields; and what is asked of them."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.operators.rules import Level


@dataclass(frozen=True)
class MentionTable:
    """Rows of a DataFrame as mentions: a unique long id, a weight of at least 0, and named fields."""

    df: DataFrame
    id_col: str
    weight_col: str | None = None
    fields: tuple[str, ...] = ()

    def mentions(self) -> DataFrame:
        """record_id, weight, rep (a struct of the fields)."""
        weight = F.lit(1.0) if self.weight_col is None else F.col(self.weight_col).cast("double")
        return self.df.select(F.col(self.id_col).cast("long").alias("record_id"), weight.alias("weight"), F.struct(*self.fields).alias("rep"))

    def problems(self) -> DataFrame:
        """One row: rows, null_ids, repeated_ids, bad_weights."""
        m = self.mentions()
        repeated = m.groupBy("record_id").count().where("count > 1").agg(F.count("*").alias("repeated_ids"))
        return m.agg(F.count("*").alias("rows"), F.count_if(F.col("record_id").isNull()).alias("null_ids"), F.count_if(F.col("weight").isNull() | (F.col("weight") < 0) | F.isnan("weight")).alias("bad_weights")).crossJoin(repeated)

    def validate(self) -> MentionTable:
        """Raises if ids repeat or are null, or weights are null or negative: the bounds need weights of at least 0."""
        missing = [c for c in (self.id_col, *([self.weight_col] if self.weight_col else []), *self.fields) if c not in self.df.columns]
        if missing:
            raise ValueError(f"no such columns: {missing}")
        r = self.problems().first()
        if r.null_ids or r.repeated_ids or r.bad_weights:
            raise ValueError(f"{r.null_ids} null ids, {r.repeated_ids} repeated ids, {r.bad_weights} null or negative weights")
        return self


@dataclass(frozen=True)
class TopKQuery:
    """K groups by count or weight, R answers, through levels of rules, with a scorer for what they leave open."""

    k: int
    levels: list[Level] = field(default_factory=list)
    r: int = 1
    scorer: object = None
    tie: str = "keep"
    passes: int = 2
    floor: str = "cover"
    rep: str = "heaviest"
    use_sure: bool = True
    use_maybe: bool = True

    def __post_init__(self):
        if self.k < 1 or self.r < 1:
            raise ValueError("k and r start at 1")
        if self.tie not in ("keep", "drop"):
            raise ValueError("tie is 'keep' or 'drop'")
