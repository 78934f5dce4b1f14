"""Quality rules by distribution divergence (DataFrame functions only).

Each text becomes two histograms: of character classes, and of the common words of its language with one cell
for words of punctuation and symbols alone (separators and the like) and one for all others.  Both are compared
with the language's reference, the pooled histograms of its texts that pass the counting rules, by Jensen-Shannon distance (base 2, so 0
to 1).  With common words at 0.17 to 0.19 of the references, a text without any lies just above ``max_common``
and clean texts of ``guard_words`` just below.  A text fails a histogram only if it is long enough to tell
(``min_chars``, ``min_words``) and if the language's reference rests on ``min_reference`` texts.  Counting
rules (few words, repeated windows) come first and fail a text whatever its divergence.

All of it happens inside the row; only the counts, never texts, are shuffled, for the references.

Defined results: a null text has no words; very long texts count whole; a distance or share just at its limit passes; a text of an unknown language (or none) is compared with the pool of
all such texts, by the same guards; repeated rows each return a row; an empty table gives an empty result; input
columns that clash are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, materialise, row_uid, text_or_empty, without

SPACE = r"[\x20\x09-\x0D]"
#: Common function words by language.
COMMON = {
    "en": ["the", "of", "and", "to", "in", "is", "that", "for", "it", "with", "as", "was"],
    "de": ["der", "die", "und", "in", "den", "von", "zu", "das", "mit", "sich", "des", "auf"],
    "fr": ["de", "la", "le", "et", "les", "des", "en", "un", "du", "une", "que", "dans"],
    "es": ["de", "la", "que", "el", "en", "y", "a", "los", "se", "del", "las", "un"],
}
#: Character classes in the order in which they are taken out of the text; whatever is left is the last class.
CLASSES = {"lower": r"[a-z\x20\x09-\x0D]+", "upper": r"[A-Z]+", "digit": r"[0-9]+", "symbol": r"[#*$%&|<>!=+~^{}\[\]\\/@_`]+", "stop": r"[.,;:?'\"()-]+"}
#: A word of punctuation and symbols alone, with the white space before it.
BARE = r"(?:^|[\x20\x09-\x0D])[\p{P}\p{S}]++(?![^\x20\x09-\x0D])"
WINDOW = 5


def _among(words: list[str]) -> Column:
    """Occurrences of common words in lower case, capitals or with a first capital, in lower case."""
    forms = sorted({f(w) for w in words for f in (str.lower, str.upper, str.capitalize)})
    return F.transform(F.filter("words", lambda x: x.isin(*forms)), lambda x: F.lower(x))


def _count(word: str) -> Column:
    return F.size(F.filter("common", lambda x: x == word))


def measures(docs: DataFrame) -> DataFrame:
    """doc_id, uid, lang, base measures and the two histograms of each text."""
    body = text_or_empty()
    trimmed = F.btrim(body, F.lit(" \t\n\x0b\f\r"))
    lang = F.lower(F.coalesce(F.col("lang"), F.lit("")))
    lang = F.when(lang.isin(*COMMON), lang).otherwise(F.lit(""))
    split = docs.select(
        "doc_id", row_uid("doc_id", "text").alias("uid"), lang.alias("lang"), body.alias("text"),
        F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE + "+", -1)).alias("words"),
    )
    grams = F.when(F.size("words") > WINDOW, F.transform(F.sequence(F.lit(0), F.size("words") - WINDOW), lambda i: F.xxhash64(*[F.col("words")[i + k] for k in range(WINDOW)]))).otherwise(F.array().cast("array<bigint>"))
    lines = F.filter(F.split("text", "\n", -1), lambda x: x.rlike(WORD))
    sets = F.lit(None).cast("array<string>")
    for code, words in COMMON.items():
        sets = F.when(F.col("lang") == code, _among(words)).otherwise(sets)
    counted = split.select(
        "doc_id", "uid", "lang",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.regexp_count("text", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        F.regexp_count("text", F.lit(BARE)).alias("bare"),
        (F.size(lines) - F.size(F.array_distinct(lines))).cast("long").alias("n_dup_lines"),
        grams.alias("grams"),
        F.col("text").alias("left0"),
        sets.alias("common"),
    )
    taken = [F.col("word_chars").cast("int")]
    for k, pattern in enumerate(CLASSES.values(), 1):
        counted = counted.withColumn(f"left{k}", F.regexp_replace(f"left{k - 1}", pattern, "")).withColumn(f"n{k}", F.length(f"left{k}"))
        taken.append(F.col(f"n{k}"))
    classes = F.array(*[a - b for a, b in zip(taken, taken[1:], strict=False)], taken[-1])
    counted = counted.withColumn("classes", classes).drop(*[f"left{k}" for k in range(len(taken))], *[f"n{k}" for k in range(1, len(taken))])
    sorted_ = counted.withColumn("placed", F.when(F.size(F.array_distinct("grams")) < F.size("grams"), F.sort_array(F.transform("grams", lambda g, i: F.struct(g.alias("g"), i.alias("i"))))))
    p = F.col("placed")
    n = F.size(p)
    twice = F.filter(p, lambda x, i: ((i > 0) & (F.get(p, i - 1)["g"] == x["g"])) | ((i < n - 1) & (F.get(p, i + 1)["g"] == x["g"])))
    at = sorted_.withColumn("at", F.sort_array(F.transform(twice, lambda x: x["i"])))
    a = F.col("at")
    covered = F.aggregate(F.transform(a, lambda x, i: F.least(F.lit(WINDOW), F.coalesce(F.get(a, i + 1) - x, F.lit(WINDOW)))), F.lit(0), lambda s, x: s + x)
    none = F.array(*[F.lit(0)] * len(next(iter(COMMON.values()))))
    hist = none
    for code, words in COMMON.items():
        hist = F.when(F.col("lang") == code, F.array(*[_count(k) for k in words])).otherwise(hist)
    hist = F.concat(hist, F.array("bare"))
    others = lambda total, cells: F.concat(cells, F.array((total - F.aggregate(cells, F.lit(0), lambda s, x: s + x)).cast("int")))
    full = at.select("doc_id", "uid", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"), "classes", hist.alias("hist"))
    return full.select("doc_id", "uid", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "classes", others(F.col("n_words"), F.col("hist")).alias("common"))


def _shares(cells: str) -> Column:
    total = F.aggregate(cells, F.lit(0.0), lambda s, x: s + x)
    return F.transform(cells, lambda x: F.when(total > 0, x / total).otherwise(F.lit(0.0)))


def js_distance(p: str, q: str) -> Column:
    """Jensen-Shannon distance of two arrays of shares, base 2; null where one is null."""
    part = lambda a, m: F.when(a > 0, a * F.log2(a / m)).otherwise(F.lit(0.0))
    terms = F.zip_with(p, q, lambda a, b: (part(a, (a + b) / 2) + part(b, (a + b) / 2)) / 2)
    return F.sqrt(F.greatest(F.lit(0.0), F.aggregate(terms, F.lit(0.0), lambda s, x: s + x)))


def references(measured: DataFrame) -> DataFrame:
    """lang, texts, ref_classes, ref_common: one row for each known language and one for the rest, where there are texts."""
    sums = lambda c, n: F.array(*[F.sum(F.col(c)[i].cast("double")) for i in range(n)])
    pooled = measured.groupBy("lang").agg(F.count("*").alias("texts"), sums("classes", len(CLASSES) + 1).alias("c"), sums("common", len(COMMON["en"]) + 2).alias("w"))
    return pooled.select("lang", "texts", _shares("c").alias("ref_classes"), _shares("w").alias("ref_common"))


def judge(measured: DataFrame, min_words: int = 10, max_repeat: int = 20, guard_words: int = 50, guard_chars: int = 200, min_reference: int = 20, max_classes: float = 0.35, max_common: float = 0.3) -> DataFrame:
    """``measured`` with base_failed, the two distances and kept."""
    base = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat * F.col("n_words"))
    # One row for each known language and one for all others: broadcast by construction.
    known = measured.join(F.broadcast(references(measured.where(~base))), "lang", "left")
    scored = known.select(
        "doc_id", "uid", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "lang", "texts",
        _shares("classes").alias("p_classes"), _shares("common").alias("p_common"), "ref_classes", "ref_common",
    ).withColumn("js_classes", js_distance("p_classes", "ref_classes")).withColumn("js_common", js_distance("p_common", "ref_common"))
    trusted = F.coalesce(F.col("texts") >= min_reference, F.lit(False))
    # Without a reference there is no distance, and nothing to fail by.
    odd = trusted & (((F.col("word_chars") >= guard_chars) & (F.col("js_classes") > max_classes)) | ((F.col("n_words") >= guard_words) & (F.col("js_common") > max_common)))
    return scored.select("doc_id", "uid", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", base.alias("base_failed"), (~base & ~odd).alias("kept"), "js_classes", "js_common")


def assess(docs: DataFrame, **limits) -> DataFrame:
    """The verdict on each row of ``docs``."""
    verdict = judge(materialise(measures(docs), "measures"), **limits).drop("uid")
    return verdict.withColumns({c: F.round(c, 6) for c in ("js_classes", "js_common")})


def keep_good(docs: DataFrame, **limits) -> DataFrame:
    """``docs`` without the rows that fail; texts are not dealt out for it."""
    bad = judge(materialise(measures(docs), "measures"), **limits).where(~F.col("kept")).select("uid").distinct()
    return without(docs, materialise(bad, "rejected"))
