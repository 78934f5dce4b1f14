"""Incremental secret scan over a blob ledger (DataFrame functions only).

Every version of every text is addressed by the SHA-256 of its content.  The ledger holds the pairs
(blob, rule version) scanned so far with their findings, none included; a scan reads only the pairs that it lacks,
and findings are joined back to every path (``doc_id``) that holds the blob.  Copies are passed over where they lie,
so a text that a third of all paths share is scanned once.

Rules may change between versions: each rule carries its version, so a changed rule is scanned anew over all
blobs while the other rules' findings stay.

Defined results: a null text is the empty blob; very long texts are scanned whole; at equal starts spans come in
the order of the rules; repeated rows each return a row; a null id is a path like any
other; an empty table gives an empty result; only ``doc_id`` and ``text`` are read, whatever other columns say.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import few, materialise, text_or_empty


@dataclass(frozen=True)
class Rule:
    """A pattern; matches whose ``group`` is shorter than ``least`` characters are dropped."""

    kind: str
    version: int
    pattern: str
    least: int
    group: int = 0

    @property
    def key(self) -> str:
        return f"{self.kind}@{self.version}"


#: The order of the rules is the order of kinds at equal starts.
BASE = (
    Rule("assign", 1, r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]++)""", 6, 2),
    Rule("access", 1, r"AKIA[A-Z0-9]++", 20),
    Rule("hex", 1, r"[0-9a-f]{24,}+", 24),
)
#: Added by the method: well-known token prefixes and private key headers.
ADDED = (
    Rule("key_header", 1, r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----", 1),
    Rule("forge", 1, r"gh[pousr]_[A-Za-z0-9]{36}", 40),
    Rule("webtoken", 1, r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 30),
)
SPAN = "array<struct<start:int,rank:int,kind:string,end:int>>"
LEDGER = f"blob binary, rule string, spans {SPAN}"


def _spans(rule: Rule, rank: int) -> Column:
    """Spans of one rule, as code points.  Pieces between matches and matches themselves give the positions."""
    text = F.col("text")
    pieces = F.split(text, rule.pattern, -1)
    matches = F.regexp_extract_all(text, F.lit(rule.pattern), 0)
    judged = F.regexp_extract_all(text, F.lit(rule.pattern), rule.group)
    state = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["0"])
        end = start + F.length(x["1"])
        span = F.struct(start.alias("start"), F.lit(rank).alias("rank"), F.lit(rule.kind).alias("kind"), end.alias("end"))
        kept = F.when(F.length(x["2"]) >= rule.least, F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"])
        return F.struct(end.alias("at"), kept.alias("spans"))

    zipped = F.transform(F.arrays_zip(pieces, matches, judged), lambda x: F.struct(x["0"].alias("0"), x["1"].alias("1"), x["2"].alias("2")))
    matched = F.filter(zipped, lambda x: x["1"].isNotNull())
    return F.when(text.rlike(rule.pattern), F.aggregate(matched, state, step)["spans"]).otherwise(F.array().cast(SPAN))


def _blob() -> Column:
    return F.unhex(F.sha2(text_or_empty().cast("binary"), 256))


def scan(docs: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = BASE + ADDED) -> DataFrame:
    """New ledger rows for the pairs that ``ledger`` lacks: blob, rule, spans (also where there are none).

    Which blobs and rules are open is decided on addresses alone.  One row of each open blob is then read where it
    lies: rows are picked by address and id, and texts are only dealt out if neither the open blobs nor the copies
    to pass over are few.
    """
    keys, empty = [r.key for r in rules], F.array().cast(SPAN)
    addressed = docs.select(_blob().alias("blob"), "doc_id", text_or_empty().alias("text"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("n"), "doc_id")).alias("first")
    known = materialise(addressed.groupBy("blob").agg(first, F.count("*").alias("copies")), "blobs").select("blob", F.col("first.doc_id").alias("__first"), "copies")
    if ledger is None:
        open_, wanted = known.withColumn("lacks", F.array(*[F.lit(k) for k in keys])), None
    else:
        seen = ledger.where(F.col("rule").isin(*keys)).groupBy("blob").agg(F.collect_set("rule").alias("seen"))
        lacks = F.array_except(F.array(*[F.lit(k) for k in keys]), F.coalesce("seen", F.array().cast("array<string>")))
        open_ = materialise(known.join(seen, "blob", "left").withColumn("lacks", lacks).where(F.size("lacks") > 0).drop("seen"), "open")
        kinds = open_.groupBy("lacks").count().limit(2).collect()
        every = len(kinds) == 1 and kinds[0]["count"] == known.count()
        open_, wanted = (open_, open_.select("blob", "__first", "lacks")) if not every else (known.withColumn("lacks", F.array(*[F.lit(k) for k in kinds[0]["lacks"]])), None)
    if wanted is not None:
        rows = addressed.join(few(wanted), "blob").where(F.col("doc_id").eqNullSafe(F.col("__first")))
        asked = keys
    else:
        # All blobs lack the same rules: only the copies are passed over.
        asked = keys if ledger is None else list(kinds[0]["lacks"]) if kinds else []
        again = materialise(open_.where("copies > 1").select("blob", "__first", F.lit(True).alias("many")), "copies")
        rows = addressed.join(few(again), "blob", "left").where(F.col("many").isNull() | F.col("doc_id").eqNullSafe(F.col("__first"))).withColumn("lacks", F.array(*[F.lit(k) for k in asked]))
    lacking = lambda r: F.array_contains("lacks", r.key)
    found = rows.select("blob", *[F.when(lacking(r), _spans(r, i)).alias(r.key) for i, r in enumerate(rules) if r.key in asked])
    cells = [F.struct(F.lit(k).alias("rule"), F.col(f"`{k}`").alias("spans")) for k in asked]
    pairs = found.select("blob", F.inline(F.array(*cells))) if cells else known.select("blob", F.lit("").alias("rule"), empty.alias("spans")).limit(0)
    # Rows that are equal in id and text are read twice and written once.
    return pairs.where(F.col("spans").isNotNull()).groupBy("blob", "rule").agg(F.max("spans").alias("spans"))


def _listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def findings(docs: DataFrame, ledger: DataFrame, rules: tuple[Rule, ...] = BASE + ADDED) -> DataFrame:
    """One row for each path: doc_id, n_assign, n_access, n_hex, base_sha256, spans."""
    hits = ledger.where(F.col("rule").isin(*[r.key for r in rules]) & (F.size("spans") > 0))
    by_blob = hits.groupBy("blob").agg(F.array_sort(F.flatten(F.collect_list("spans"))).alias("all"))
    paths = docs.select("doc_id", _blob().alias("blob"))
    joined = paths.join(by_blob, "blob", "left").withColumn("all", F.coalesce("all", F.array().cast(SPAN)))
    base = F.filter("all", lambda s: s["rank"] < len(BASE))
    of = lambda kind: F.size(F.filter("all", lambda s: s["kind"] == kind))
    counts = [of(r.kind).cast("long").alias(f"n_{r.kind}") for r in BASE]
    return joined.select("doc_id", *counts, F.sha2(_listed(base), 256).alias("base_sha256"), _listed(F.col("all")).alias("spans"))


def scan_all(docs: DataFrame) -> DataFrame:
    """Two scans of a corpus with one ledger: the base rules over all blobs, then a later version of the rule set with
    the added ones, which reads only the pairs that the ledger lacks.  Both write clean blobs too, so the next scan
    reads new blobs alone."""
    first = materialise(scan(docs, None, BASE), "ledger")
    second = materialise(scan(docs, first, BASE + ADDED), "ledger")
    return findings(docs, first.unionByName(second))
