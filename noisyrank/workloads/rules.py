"""The experiments' rules, as level lists over the workload views' fields."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from noisyrank.functions.similarity import coauthor_similarity, common_fraction, jaccard, jaro_winkler, name_similarity, overlap, overlap_small
from noisyrank.operators.blocks import Block
from noisyrank.operators.rules import Level, MaybeRule, SureRule, share_of_smaller
from noisyrank.workloads.dialect import render
from noisyrank.workloads.views import GRAMS, INITIAL_SET

def _none():
    return F.expr("cast(array() as array<string>)")


# Exams: name, class, school, birth_date, grams, initial_set.
EXAM_S1 = SureRule.equal("name", "class", "school", "birth_date", name="exam_s1")
EXAM_S2 = SureRule(
    "exam_s2",
    lambda g: F.when(g("birth_date").isNotNull(), F.array(F.concat_ws("\x01", g("class"), g("school"), g("birth_date").cast("string")))).otherwise(_none()),
    lambda a, b: overlap_small(a("grams"), b("grams")) >= 0.9 - 1e-9,
    block=Block(lambda g: F.when(g("birth_date").isNotNull(), F.concat_ws("\x01", g("class"), g("school"), g("birth_date").cast("string"))), "grams", share_of_smaller(0.9)),
)
EXAM_N1 = MaybeRule(
    "exam_n1",
    lambda g: F.transform(g("initial_set"), lambda i: F.concat_ws("\x01", g("class"), g("school"), i)),
    block=Block(lambda g: F.concat_ws("\x01", g("class"), g("school")), "initial_set", lambda shared, least: shared >= 1),
)
EXAM_N2 = MaybeRule.overlap_small("grams", 0.5, strict=False, equal=("class", "school"), name="exam_n2")
EXAMS = [Level(EXAM_S1, EXAM_N1), Level(EXAM_S2, EXAM_N2)]


def _of_name(rule, tokens: str, few: bool = False):
    """The same rule for rows that have a name and no tokens: they are made of it where a block's pairs are counted."""
    return replace(rule, block=replace(rule.block, tokens="name", made=render(tokens.replace("name", "tokens"), False), few=few))


#: The same levels for groups of name, class, school and birth_date alone.
EXAMS_BY_NAME = [Level(EXAM_S1, _of_name(EXAM_N1, INITIAL_SET, True)), Level(_of_name(EXAM_S2, GRAMS), _of_name(EXAM_N2, GRAMS))]

# Authors: name, words, initials, initial_set, grams, last, coauthors, rare_words.
def _rare_pairs(g):
    """Initials with each two of the rare words: equal initials and two rare words in common are a shared key."""
    rare = g("rare_words")
    return F.flatten(F.transform(rare, lambda w, i: F.transform(F.slice(rare, i + F.lit(2), F.greatest(F.size(rare), F.lit(1))), lambda v: F.concat_ws("\x01", g("initials"), w, v))))


AUTHOR_S1 = SureRule("author_s1", _rare_pairs)
AUTHOR_S2 = SureRule(
    "author_s2",
    lambda g: F.when(g("last").isNotNull(), F.array(F.concat_ws("\x01", g("initials"), g("last")))).otherwise(_none()),
    lambda a, b: overlap(a("coauthors"), b("coauthors")) >= 3,
)
AUTHOR_N1 = MaybeRule.overlap_small("grams", 0.6, name="author_n1")
AUTHOR_N2 = MaybeRule.overlap_small("grams", 0.6, and_also=lambda a, b: F.arrays_overlap(a("initial_set"), b("initial_set")), name="author_n2")
AUTHORS = [Level(AUTHOR_S1, AUTHOR_N1), Level(AUTHOR_S2, AUTHOR_N2)]


def _nearly_whole(g):
    """Keys of sets that have more than nine tenths of the larger one's words in common.

    If the larger one has up to 10 words, the sets are equal; up to 20, each lacks at most a word of what both have;
    beyond, sorted words are offered, the rest and one. A row has the keys of all sizes that its partner may have.
    """
    words = g("all_words")
    n = F.size(words)
    of = F.array(F.aggregate(words, F.lit(0).cast("long"), lambda h, w: h.bitwiseXOR(F.xxhash64(w))))  # one hash of the set, in any order
    whole = F.when(n.between(1, 10), F.transform(of, lambda h: F.xxhash64(F.lit("="), h)))
    less = F.when(n.between(10, 20), F.flatten(F.transform(of, lambda h: F.concat(F.array(h), F.transform(words, lambda w: h.bitwiseXOR(F.xxhash64(w)))))))
    some = F.when(n >= 19, F.transform(F.slice(F.sort_array(words), 1, F.floor(n * 0.1).cast("int") + 1), lambda w: F.xxhash64(F.lit("+"), w)))
    return F.concat(*[F.coalesce(k, F.expr("cast(array() as array<bigint>)")) for k in (whole, less, some)])


#: Whole records with more than nine tenths of their words in common, as a pre-merge.
CITATION_PREMERGE = SureRule("citation_premerge", _nearly_whole, lambda a, b: common_fraction(a("all_words"), b("all_words"), "large") > 0.9 + 1e-9)

# Addresses: name_words, address_words, all_words, initials, pin.
ASSET_S1 = SureRule(
    "asset_s1",
    lambda g: F.transform(g("name_words"), lambda w: F.concat_ws("\x01", g("initials"), w)),
    lambda a, b: (overlap_small(a("name_words"), b("name_words")) > 0.7 + 1e-9) & (overlap_small(a("address_words"), b("address_words")) >= 0.6 - 1e-9),
)
ASSET_N1 = MaybeRule.shares_word("all_words", 4, name="asset_n1")
ASSETS = [Level(ASSET_S1, ASSET_N1)]

# Documents: print, n_shingles, and shingles, those that another print has too.
DOCUMENT_S1 = SureRule.equal("print", name="document_s1")
DOCUMENT_S2 = SureRule.jaccard_at_least("shingles", 0.9, name="document_s2", whole="n_shingles")
DOCUMENT_N1 = MaybeRule.overlap_small("shingles", 0.3, strict=False, name="document_n1", whole="n_shingles")
DOCUMENTS = [Level(DOCUMENT_S1, DOCUMENT_N1), Level(DOCUMENT_S2, DOCUMENT_N1)]

# Sites: site, title, title_words.
SITE_S1 = SureRule.equal("site", "title", name="site_s1")
SITE_N1 = MaybeRule("site_n1", lambda g: F.array(g("site")))
SITES = [Level(SITE_S1, SITE_N1)]

def _own_name_similarity(a, b):
    return name_similarity(a("name"), b("name"), a("words"), b("words"), a("idf"), a("max_idf"))


def _squashed_edits(a, b):
    return F.levenshtein(F.replace(a("name"), F.lit(" "), F.lit("")), F.replace(b("name"), F.lit(" "), F.lit("")))


def _squashed_swaps(a, b):
    """Edits that leave the length as it is: letters in place of others."""
    size = lambda g: F.char_length(F.replace(g("name"), F.lit(" "), F.lit("")))
    return _squashed_edits(a, b) - F.abs(size(a) - size(b))


EXAM_FEATURES = {
    "edits": _squashed_edits,
    "swapped": _squashed_swaps,
    "gram_overlap": lambda a, b: overlap_small(a("grams"), b("grams")),
    "gram_jaccard": lambda a, b: jaccard(a("grams"), b("grams")),
    "same_birth": lambda a, b: F.coalesce((a("birth_date") == b("birth_date")).cast("double"), F.lit(0.0)),
}
AUTHOR_FEATURES = {
    "gram_overlap": lambda a, b: overlap_small(a("grams"), b("grams")),
    "gram_jaccard": lambda a, b: jaccard(a("grams"), b("grams")),
    "same_last": lambda a, b: F.coalesce((a("last") == b("last")).cast("double"), F.lit(0.0)),
    "same_initials": lambda a, b: (a("initials") == b("initials")).cast("double"),
    "edit": lambda a, b: 1 - F.levenshtein(a("name"), b("name")) / F.greatest(F.char_length(a("name")), F.char_length(b("name")), F.lit(1)),
}
#: For the final scorer: idf (a map of the row's own words), max_idf and coauthor_words too.
AUTHOR_FINAL_FEATURES = {
    "gram_jaccard": lambda a, b: jaccard(a("grams"), b("grams")),
    "gram_overlap": lambda a, b: overlap(a("grams"), b("grams")),
    "initial_jaccard": lambda a, b: jaccard(a("initial_set"), b("initial_set")),
    "initial_overlap": lambda a, b: overlap(a("initial_set"), b("initial_set")),
    "coauthor_jaccard": lambda a, b: jaccard(a("coauthors"), b("coauthors")),
    "coauthor_overlap": lambda a, b: overlap(a("coauthors"), b("coauthors")),
    "jaro_winkler": lambda a, b: jaro_winkler(a("name"), b("name")),
    "name": lambda a, b: _own_name_similarity(a, b),
    "coauthor_names": lambda a, b: coauthor_similarity(_own_name_similarity(a, b), a("coauthor_words"), b("coauthor_words")),
}
ASSET_FEATURES = {
    "edits": _squashed_edits,
    "name_overlap": lambda a, b: overlap_small(a("name_words"), b("name_words")),
    "address_overlap": lambda a, b: overlap_small(a("address_words"), b("address_words")),
    "gram_jaccard": lambda a, b: jaccard(a("grams"), b("grams")),
    "same_pin": lambda a, b: (a("pin") == b("pin")).cast("double"),
    "edit": lambda a, b: 1 - F.levenshtein(a("name"), b("name")) / F.greatest(F.char_length(a("name")), F.char_length(b("name")), F.lit(1)),
}
