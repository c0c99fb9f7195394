"""The experiments' record sets as views over the given tables, with noise from md5 so that both engines see one text.

Every view carries ``entity``, the hidden key, which only tests, measures and training read.
"""

from __future__ import annotations

from noisyrank.workloads.dialect import Views

#: Views that many others read are written once per session and table folder.
V = Views(kept=("name_dictionary",))

#: Least IDF (base 2) of a name's words for two such names to be one author if their initials are equal.
RARE = 3.0
#: Words kept in the dictionary at most, those of the smallest md5.
DICTIONARY_WORDS = 1 << 20

V.add("dictionary_words", """
SELECT DISTINCT word FROM (SELECT @letters(text) AS word FROM {documents} WHERE lang = 'en') WHERE length(word) BETWEEN 6 AND 9
""")
V.add("name_dictionary", f"""
SELECT row_number() OVER (ORDER BY h, word) - 1 AS idx, word FROM (
  SELECT md5(word) AS h, word FROM {{dictionary_words}} ORDER BY h, word LIMIT {DICTIONARY_WORDS}
)
""")

# W1: authors of citations. An order is a citation, a line's part stands for an author through a cubic skew.
V.add("author_raw", """
SELECT l_orderkey AS o, l_partkey AS p, sum(l_quantity) AS weight FROM {lineitem} GROUP BY l_orderkey, l_partkey
""")
V.add("author_keyed", """
SELECT o, p, weight, @div(p * p * p; n * n) AS entity, @num(concat('a', @str(o), '-', @str(p))) % 100 AS noise
FROM {author_raw} CROSS JOIN (SELECT max(p_partkey) + 1 AS n FROM {part})
""")
V.add("author_named", """
SELECT o, p, weight, entity, noise,
  concat(CASE WHEN noise < 20 THEN substr(f.word, 1, 1) WHEN noise < 25 THEN concat(substr(f.word, 1, 2), substr(f.word, 4)) ELSE f.word END, ' ', s.word) AS name
FROM {author_keyed} JOIN {name_dictionary} f ON f.idx = entity % 101 JOIN {name_dictionary} s ON s.idx = 101 + entity % 997
""")
V.add("author_mentions", """
SELECT a.o * 1000000000 + a.p AS record_id, a.name AS author, @noself(c.names; a.name) AS coauthors, a.o AS citation,
  year(o_orderdate) AS year, a.weight, a.entity
FROM {author_named} a JOIN (SELECT o, @collect(name) AS names FROM {author_named} GROUP BY o) c ON a.o = c.o
  JOIN {orders} ON o_orderkey = a.o
""")
V.add("author_rows", """
SELECT record_id, weight, entity, author AS name, @words(author) AS words, @initials(@words(author)) AS initials, @initial_set(@words(author)) AS initial_set,
  @grams(author) AS grams, @last(@words(author)) AS last, coauthors
FROM {author_mentions}
""")
V.add("author_idf", """
SELECT word, count(*) AS df, @log2(@double(max(n)) / count(*)) AS idf
FROM (SELECT DISTINCT record_id, @unnest(words) AS word FROM {author_rows}) CROSS JOIN (SELECT count(*) AS n FROM {author_rows}) GROUP BY word
""")
#: author_rows with the name's rare words, longer than a letter.
V.add("author_rare", f"""
SELECT r.record_id, r.weight, r.entity, r.name, r.words, r.initials, r.initial_set, r.grams, r.last, r.coauthors, x.rare_words
FROM {{author_rows}} r JOIN (
  SELECT record_id, @gather(CASE WHEN length(w.word) > 1 AND idf >= {RARE} THEN w.word END) AS rare_words
  FROM (SELECT DISTINCT record_id, @unnest(words) AS word FROM {{author_rows}}) w JOIN {{author_idf}} i ON w.word = i.word GROUP BY record_id
) x ON r.record_id = x.record_id
""")

# W2: exam papers of students; the cubic skew is optional.
V.add("exam_raw", """
SELECT l_orderkey AS o, l_partkey AS p, l_linenumber AS n, max(l_shipdate) AS shipped, sum(CASE WHEN l_extendedprice > 0 THEN l_extendedprice ELSE 0.0 END) AS weight
FROM {lineitem} GROUP BY l_orderkey, l_partkey, l_linenumber
""")

#: Tokens of an exam paper's name.
GRAMS, INITIAL_SET = "@grams(@rx(lower(name); ' '; ''))", "@initial_set(@words(name))"


def _exams(name: str, key: str) -> None:
    V.add(f"{name}_keyed", f"""
SELECT *, k % nd AS di FROM (
  SELECT o, p, n, shipped, weight, {key} AS k, nd, @num(concat('x', @str(o), '-', @str(p), '-', @str(n))) % 100 AS noise
  FROM {{exam_raw}} CROSS JOIN (SELECT max(p_partkey) + 1 AS np FROM {{part}}) CROSS JOIN (SELECT count(*) AS nd FROM {{name_dictionary}})
)
""")
    V.add(f"{name}_mentions", f"""
SELECT o * 1000000000 + p * 1000 + n AS record_id, k AS entity, weight, n AS paper, p_type AS class, p_brand AS school,
  CASE WHEN noise < 10 THEN @rx(full_name; ' '; '') WHEN noise < 15 THEN concat(substr(full_name, 1, 4), substr(full_name, 6)) ELSE full_name END AS name,
  CASE WHEN noise >= 15 AND noise < 25 THEN @day(shipped) ELSE @plus_days(1990-01-01; k % 9000) END AS birth_date
FROM (
  SELECT e.*, p_type, p_brand, concat(p_name, ' ', d.word) AS full_name FROM {{{name}_keyed}} e JOIN {{part}} ON p_partkey = k JOIN {{name_dictionary}} d ON d.idx = di
)
""")
    V.add(f"{name}_rows", f"""
SELECT record_id, weight, entity, name, class, school, birth_date, {GRAMS} AS grams, {INITIAL_SET} AS initial_set
FROM {{{name}_mentions}}
""")


_exams("exam", "p")
_exams("exam_skew", "@div(p * p * p; np * np)")

# W3: asset providers; two customers make a household with one address.
STOP = "'street', 'road', 'house', 'near', 'flat', 'the'"


def _assets(name: str, key: str, hard: bool) -> None:
    first = "CASE WHEN noise >= 10 AND noise < 25 THEN concat(substr(f, 1, 2), substr(f, 4)) ELSE f END"
    if hard:
        first = "CASE WHEN noise >= 10 AND noise < 20 THEN substr(f, 1, 1) ELSE f END"
    parts = ", ' ', ".join(f"CASE WHEN noise < 10 AND drop_at = {i} THEN '' ELSE w{i} END" for i in range(5))
    joins = " ".join(f"JOIN {{name_dictionary}} d{i} ON d{i}.idx = {off} + h % {mod}" for i, (off, mod) in enumerate([(1200, 211), (1500, 307), (1900, 401), (2400, 503), (3000, 601)]))
    V.add(f"{name}_keyed", f"""
SELECT o_orderkey AS o, o_totalprice, {key} AS k, @num(concat('s', @str(o_orderkey))) AS h0
FROM {{orders}} CROSS JOIN (SELECT max(c_custkey) + 1 AS nc FROM {{customer}})
""")
    V.add(f"{name}_mentions", f"""
SELECT o AS record_id, k AS entity, CASE WHEN o_totalprice > 0 THEN o_totalprice ELSE 0.0 END AS weight,
  concat({first}, ' ', s) AS name,
  trim(@rx(concat({parts}, CASE WHEN noise >= 25 AND noise < 40 THEN ' street house road' ELSE '' END); ' +'; ' ')) AS address,
  CASE WHEN pin_noise < 3 THEN '' ELSE pin END AS pin
FROM (
  SELECT a.o, a.k, a.o_totalprice, a.h0 % 100 AS noise, @div(a.h0; 100) % 5 AS drop_at, @div(a.h0; 1000) % 100 AS pin_noise, lpad(@str(c_nationkey), 6, '0') AS pin,
    f.word AS f, s.word AS s, {", ".join(f"d{i}.word AS w{i}" for i in range(5))}
  FROM (SELECT *, @div(k; 2) AS h FROM {{{name}_keyed}}) a JOIN {{customer}} ON c_custkey = a.k
    JOIN {{name_dictionary}} f ON f.idx = a.k % 101 JOIN {{name_dictionary}} s ON s.idx = 101 + a.h % 997 {joins}
)
""")
    V.add(f"{name}_rows", f"""
SELECT record_id, weight, entity, name, pin, @initials(@words(name)) AS initials, @without(@words(name); {STOP}) AS name_words,
  @without(@words(address); {STOP}) AS address_words, @without(@words(concat(name, ' ', address)); {STOP}) AS all_words, @grams(@rx(lower(name); ' '; '')) AS grams
FROM {{{name}_mentions}}
""")


_assets("asset", "o_custkey", False)
_assets("asset_skew", "@div(o_custkey * o_custkey * o_custkey; nc * nc)", False)
_assets("asset_hard", "o_custkey", True)

# W6: documents as mentions of what they are copies of.
V.add("document_mentions", """
SELECT doc_id AS record_id, 1.0 AS weight, md5(array_to_string_(words)) AS print, lang, source, words FROM (
  SELECT doc_id, lang, source, @words(text) AS words FROM {documents}
)
""".replace("array_to_string_(words)", "@initials(words)"))

# W7: pages as mentions of sites.
V.add("host_mentions", """
SELECT page_id AS record_id, @double(1) AS weight, host, @rx(host; '^(www|m|blog)[.]'; '') AS site, title, @distinct(@words(title)) AS title_words
FROM (SELECT page_id, concat(CASE @num(concat('w', @str(page_id))) % 4 WHEN 0 THEN 'www.' WHEN 1 THEN 'm.' WHEN 2 THEN 'blog.' ELSE '' END, @host(url)) AS host, @title(html) AS title FROM {pages})
""")

# W8: an event feed that mentions organisations.
V.add("feed_mentions", """
SELECT event_id, ts, entity, event_type, weight,
  CASE WHEN noise < 10 THEN upper(concat(a, ' ', b)) WHEN noise < 20 THEN concat(a, ', ', b) WHEN noise < 25 THEN concat(a, ' ', b, ' inc') ELSE concat(a, ' ', b) END AS organisation
FROM (
  SELECT event_id, ts, user_id AS entity, event_type, CASE WHEN value > 0 THEN value ELSE 0.0 END AS weight, @num(concat('f', @str(event_id))) % 100 AS noise, x.word AS a, y.word AS b
  FROM {events} JOIN {name_dictionary} x ON x.idx = user_id % 97 JOIN {name_dictionary} y ON y.idx = 200 + user_id % 1009
)
""")

V.add("author_names", """
SELECT name, min(record_id) AS id, min(record_id) AS record_id, min(entity) AS entity, min(coauthors) AS coauthors, count(*) AS n, any_value(words) AS words, any_value(grams) AS grams, any_value(initials) AS initials, any_value(initial_set) AS initial_set, any_value(last) AS last
FROM {author_rows} GROUP BY name
""")

# W5: four small sets with known entities.
V.add("small_authors", """
SELECT record_id, name, entity, words, grams, initials, initial_set, last, coauthors FROM (
  SELECT *, row_number() OVER (ORDER BY md5(concat('', name)), name) AS nth FROM {author_names}
) WHERE nth <= 1800
""")
V.add("small_addresses", """
SELECT record_id, name, entity, weight, name_words, address_words, all_words, grams, initials, pin FROM (
  SELECT *, row_number() OVER (ORDER BY md5(@str(record_id)), record_id) AS nth FROM {asset_rows}
) WHERE nth <= 306
""")
V.add("small_shops", """
SELECT k * 2 + side AS record_id, k AS entity, @double(1) AS weight,
  CASE WHEN side = 1 AND @num(concat('r', @str(k))) % 3 = 0 THEN concat(substr(a.word, 1, 1), ' ', b.word) ELSE concat(a.word, ' ', b.word) END AS name
FROM (SELECT k, side FROM (SELECT c_custkey AS k FROM {customer} WHERE c_custkey < 734) CROSS JOIN (SELECT 0 AS side UNION ALL SELECT 1) WHERE side = 0 OR k < 126)
  JOIN {name_dictionary} a ON a.idx = k % 211 JOIN {name_dictionary} b ON b.idx = 300 + k % 907
""")
V.add("small_citations", """
SELECT record_id, name, entity, words, grams, initials, initial_set, last, coauthors FROM (
  SELECT *, row_number() OVER (ORDER BY md5(concat('second', name)), name) AS nth FROM {author_names}
) WHERE nth <= 1700
""")

# Groups of equal rows, as the first level's merge leaves them.
V.add("exam_groups", """
SELECT min(record_id) AS group_id, round(sum(weight), 2) AS size, count(*) AS n_members, min(entity) AS entity, name, class, school, birth_date,
  any_value(grams) AS grams, any_value(initial_set) AS initial_set FROM {exam_rows} GROUP BY name, class, school, birth_date
""")

V.add("name_pairs", """
SELECT a.name AS name_a, b.name AS name_b, a.words AS words_a, b.words AS words_b, a.grams AS grams_a, b.grams AS grams_b
FROM {author_names} a JOIN {author_names} b ON a.last = b.last AND a.name < b.name
""")
V.add("exam_urgent", """
SELECT r.* FROM {exam_rows} r JOIN {orders} ON o_orderkey = @div(r.record_id; 1000000000) WHERE o_orderpriority = '1-URGENT'
""")
V.add("citations", """
SELECT citation, @distinct(@words(concat(min(author), ' ', string_agg_(author), ' ', @str(min(year))))) AS all_words FROM {author_mentions} GROUP BY citation
""".replace("string_agg_(author)", "string_agg(author, ' ')"))
