"""Personal data by weak supervision.

Four base kinds are found by pattern and checked by rule; those spans always stay.  Every base span, and every looser
candidate (long digit runs that are no card numbers, dotted numbers that are no addresses, masked mail addresses,
national phone and social security numbers, account numbers, titled names), is voted on by labelers of three sorts: patterns and
checksums, gazetteers, and words near by.  A labeler says yes, no or nothing.  Expectation-maximisation estimates for
each family of kinds how often each labeler says which for true and for false candidates, without labels; the
resulting soft labels train a logistic span classifier over votes and the shape of the span, and looser candidates
that it accepts are added.

What is gathered from the corpus for the fit is a count for each pattern of family, votes and binned shape: a bounded
number, whatever the input.

Defined results: a null text counts as empty and has no spans; very long texts are read whole; spans of one kind never
overlap, and looser candidates that touch a base span are left out; repeated rows each return a row; ``doc_id`` is an
integer or a text of one (others become null); an empty table gives an empty result; with no candidates nothing is
fitted or added; columns but doc_id and text are not read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, text_or_empty

BASE = ("email", "ip", "card", "phone")
ADDED = ("local_phone", "social", "name", "masked_email", "digits", "dotted", "account")
#: The family that a kind is judged in.
FAMILY = {"email": "mail", "masked_email": "mail", "ip": "host", "dotted": "host", "card": "card", "digits": "card", "phone": "phone", "local_phone": "phone", "social": "social", "name": "name", "account": "account"}
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
LOOSE = {
    "local_phone": re.compile(r"(?<![0-9+.-])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}(?![0-9-])"),
    "social": re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"),
    "name": re.compile(r"\b(?:Mr|Mrs|Ms|Dr|Prof|Herr|Frau|Mme|Monsieur|Madame|Sr|Sra|Don)\.?\x20[A-Z][a-z]+(?:\x20[A-Z][a-z]+)?"),
    "masked_email": re.compile(r"[A-Za-z0-9._%+-]{1,64}\x20?(?:\[at\]|\(at\)|\x20at\x20)\x20?[A-Za-z0-9-]{1,63}(?:\x20?(?:\[dot\]|\(dot\)|\x20dot\x20)\x20?[A-Za-z0-9-]{1,63}){1,4}"),
    "digits": re.compile(r"(?<![0-9.+-])[0-9](?:[\x20-]?[0-9]){12,18}(?![0-9.-])"),
    "dotted": re.compile(r"(?<![0-9.])[0-9]{1,4}(?:\.[0-9]{1,4}){3}(?![0-9.])"),
    "account": re.compile(r"\b[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?\b"),
}
#: A character that a text with any candidate of the kind holds, looked for before the pattern.
NEEDS = {"masked_email": ("at", "dot"), "dotted": (".",), "social": ("-",)}
#: Words that speak for a family when they stand near a span, words that speak against any, common
#: given names, titles of top-level domains, and prefixes of issuers of cards.
CONTEXT = {
    "phone": ("phone", "tel", "call", "fax", "mobile", "telefon", "téléphone", "teléfono", "ring", "dial", "whatsapp", "handy"),
    "social": ("ssn", "social security", "taxpayer", "social", "tax id"),
    "name": ("name", "contact", "dear", "signed", "nom", "nombre", "kontakt", "sincerely", "regards", "by", "patient"),
    "mail": ("mail", "contact", "write", "reach", "address", "correo", "courriel", "kontakt", "reply"),
    "card": ("card", "visa", "credit", "debit", "payment", "karte", "carte", "tarjeta", "expir"),
    "host": ("ip", "host", "server", "address", "client", "login", "from"),
    "account": ("iban", "account", "bank", "konto", "compte", "cuenta", "transfer"),
}
AGAINST = ("version", "invoice", "order", "isbn", "part", "serial", "model", "ticket", "commit", "build", "release", "section", "item", "sku", "ref")
GIVEN = frozenset(
    "James Mary John Anna Peter Maria Hans Julia Pierre Marie Jean Juan Carmen Jose Ana Paul Laura Thomas Sophie David Elena Robert Linda Michael Patricia William Barbara Richard Susan Joseph Jessica Charles Sarah "
    "Daniel Karen Matthew Nancy Anthony Lisa Mark Betty Steven Sandra Andrew Ashley George Emily Klaus Ursula Stefan Sabine Jürgen Monika Wolfgang Petra Uwe Heike Michel Nathalie Philippe Isabelle Alain Catherine "
    "Luis Isabel Carlos Pilar Miguel Lucia Antonio Rosa Pedro Teresa Javier Marta Pablo Alice Emma Oliver Noah Mia Leon Lena Lukas Louis Chloe Hugo Manon".split()
)
TOP = frozenset("com org net edu gov io co info biz me de fr es uk us ca it nl ch at be eu ru jp cn in br mx au".split())
ISSUERS = re.compile(r"4|5[1-5]|2[2-7]|3[47]|30[0-5]|36|38|6011|65|35")
LABELERS = ("check", "gazetteer", "near", "against", "company")
PRIOR = 10.0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Every address holds one @; its local part reaches left to the end of the match before."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at) if start < at else None
        if m:
            yield start, m.end()
            done = m.end()
        at = text.find("@", max(at + 1, done))


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if c in "0123456789")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(rank of kind, start, end), by rank and start."""
    out = [(0, s, e) for s, e in emails(text)]
    out += [(1, m.start(), m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(d := _digits(m[0])) <= 19 and luhn(d):
            out.append((2, m.start(), m.end()))
    if "+" in text:
        out += [(3, m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return out


def _iban(s: str) -> bool:
    s = s.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


def _check(family: str, found: str, digits: str) -> int:
    """Checksums and valid ranges: 1 or -1."""
    if family == "card":
        ok = luhn(digits)
    elif family == "host":
        ok = all(int(p) <= 255 and (p == "0" or p[0] != "0") for p in found.split("."))
    elif family == "phone":
        local = digits[-10:]
        ok = len(digits) >= 10 and local[0] in "23456789" and local[3] in "23456789"
    elif family == "social":
        ok = not (digits[:3] in ("000", "666") or digits[0] == "9" or digits[3:5] == "00" or digits[5:] == "0000")
    elif family == "mail":
        ok = re.split(r"[^A-Za-z0-9-]+", found)[-1].isalpha()
    elif family == "account":
        ok = _iban(found)
    else:
        ok = len(found.split()) == 3
    return 1 if ok else -1


def _gazetteer(family: str, found: str, digits: str) -> int:
    if family == "card":
        return 1 if ISSUERS.match(digits) and len(digits) in (14, 15, 16, 19) else -1
    if family == "host":
        first = int(found.split(".")[0])
        return 1 if 0 < first < 224 and first != 127 else -1
    if family == "mail":
        return 1 if re.split(r"[^A-Za-z0-9-]+", found)[-1].lower() in TOP else 0
    if family == "name":
        return 1 if any(w in GIVEN for w in found.split()[1:]) else 0
    if family == "phone":
        return 1 if found.startswith("+") or digits[-7:-4] == "555" or digits[:3] in ("800", "888", "877", "866") else 0
    return 0


def pattern_of(kind: str, text: str, start: int, end: int, base: list[tuple[int, int, int]]) -> str:
    """family:votes:shape of a candidate.  ``base``: the base spans of the text."""
    family, found = FAMILY[kind], text[start:end]
    before, after = text[max(0, start - 40) : start].lower(), text[end : end + 20].lower()
    digits = _digits(found)
    near = re.findall(r"[^\W\d_]+(?:\x20[^\W\d_]+)?", before + " " + after)
    words = {w for x in near for w in (x, *x.split())}
    said = lambda listed: any(any(w.startswith(x) for w in words) if len(x) > 3 else x in words for x in listed)
    votes = (
        _check(family, found, digits),
        _gazetteer(family, found, digits),
        1 if said(CONTEXT[family]) else 0,
        -1 if said(AGAINST) else 0,
        1 if any((s, e) != (start, end) and (abs(s - end) < 200 or abs(start - e) < 200) for _, s, e in base) else 0,
    )
    distinct = len(set(digits))
    shape = f"{min(len(digits) // 4, 5)}{'few'[min(distinct // 3, 2)] if digits else '-'}{'s' if re.search(r'[ ()-]', found) else 'c'}"
    return f"{family}:" + "".join("n0p"[v + 1] for v in votes) + f":{shape}"


def candidates(text: str, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int, str]]:
    """(rank, start, end, pattern) of looser candidates that touch no base span."""
    out = []
    for rank, (kind, pattern) in enumerate(LOOSE.items(), len(BASE)):
        if all(x in text for x in NEEDS.get(kind, ())):
            for m in pattern.finditer(text):
                if not any(s < m.end() and m.start() < e for _, s, e in base):
                    out.append((rank, m.start(), m.end(), pattern_of(kind, text, m.start(), m.end(), base)))
    return out


def estimate(votes: np.ndarray, weight: np.ndarray, rounds: int = 100) -> tuple[np.ndarray, np.ndarray, float]:
    """EM over one family: (soft labels, how often each labeler says no, nothing, yes for false and true candidates, prior).

    ``votes``: -1, 0 or 1 for each distinct row and labeler; ``weight``: how often the row occurs.  It starts from the
    sum of votes; ``PRIOR`` pseudo-counts say that labelers lean to the truth, which decides only where candidates are few.
    """
    lean = PRIOR * np.array([[0.5, 0.35, 0.15], [0.15, 0.35, 0.5]])
    said = np.stack([votes == v for v in (-1, 0, 1)], axis=2).astype(float)
    soft = 1 / (1 + np.exp(-2.0 * (votes.sum(axis=1) - 0.5)))
    for _ in range(rounds):
        rates = np.stack([(np.einsum("r,rlv->lv", weight * y, said) + p) / ((weight * y).sum() + PRIOR) for y, p in zip((1 - soft, soft), lean, strict=True)])
        prior = ((weight * soft).sum() + 1) / (weight.sum() + 2)
        logs = np.einsum("rlv,ylv->yr", said, np.log(rates))
        now = 1 / (1 + np.exp(-np.clip(np.log(prior / (1 - prior)) + logs[1] - logs[0], -30, 30)))
        done = np.abs(now - soft).max() < 1e-9
        soft = now
        if done:
            break
    return soft, rates, float(prior)


def fit(patterns: dict[str, int], steps: int = 500) -> dict[str, float]:
    """Probability of each pattern: EM in each family, then one logistic classifier over votes and shapes on its soft labels."""
    if not patterns:
        return {}
    names = sorted(patterns)
    parts = [n.split(":") for n in names]
    votes = np.array([["n0p".index(c) - 1 for c in v] for _, v, _ in parts], float)
    weight, family, soft = np.array([patterns[n] for n in names], float), np.array([f for f, _, _ in parts]), np.zeros(len(names))
    for f in np.unique(family):
        soft[family == f] = estimate(votes[family == f], weight[family == f])[0]
    # One indicator for each answer of each labeler in each family, and for each shape of a family.
    marks = [[f, *[f"{f}{i}{c}" for i, c in enumerate(v)], f"{f}/{x}"] for f, v, x in parts]
    column = {m: i for i, m in enumerate(sorted({m for row in marks for m in row}))}
    x = np.zeros((len(names), len(column)))
    for i, row in enumerate(marks):
        x[i, [column[m] for m in row]] = 1
    # Each family weighs the same, so a frequent one does not drown the others.
    share = weight / np.array([weight[family == f].sum() for f in family])
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-x @ w))
        w -= 1.0 * (x.T @ (share * (p - soft)) + 1e-3 * w)
    return dict(zip(names, (1 / (1 + np.exp(-x @ w))).tolist(), strict=True))


def extract(docs: DataFrame) -> DataFrame:
    """doc_id, base counts and digest, spans (rank, start, end, pattern)."""
    kinds = BASE + ADDED

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, spans = [], []
            for text in b.column(1).to_pylist():
                base = base_spans(text)
                counts = [0] * len(BASE)
                for r, _, _ in base:
                    counts[r] += 1
                listed = ",".join(f"{kinds[r]}:{s}:{e}" for r, s, e in base)
                rows.append([*counts, hashlib.sha256(listed.encode()).hexdigest()])
                spans.append([{"rank": r, "start": s, "end": e, "pattern": p} for r, s, e, p in [(*x, pattern_of(BASE[x[0]], text, x[1], x[2], base)) for x in base] + candidates(text, base)])
            cols = list(zip(*rows, strict=True)) or [[]] * 5
            kind = pa.list_(pa.struct([("rank", pa.int32()), ("start", pa.int32()), ("end", pa.int32()), ("pattern", pa.string())]))
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, pa.int64()) for c in cols[:4]], pa.array(cols[4], pa.string()), pa.array(spans, kind)], ["doc_id", *[f"n_{k}" for k in BASE], "base_sha256", "found"])

    schema = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, found array<struct<rank:int,start:int,end:int,pattern:string>>"
    return docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(run, schema)


def find(docs: DataFrame, least: float = 0.9) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans: one row for each row of ``docs``.

    Looser candidates join the base spans from a probability of ``least`` on, so what one labeler alone speaks for stays out.
    """
    rows = materialise(extract(docs), "pii")
    votes = rows.select(F.explode("found.pattern").alias("p")).groupBy("p").count().collect()
    accepted = [p for p, x in fit({r["p"]: r["count"] for r in votes}).items() if x >= least]
    keep = F.filter("found", lambda s: (s["rank"] < len(BASE)) | s["pattern"].isin(*accepted))
    name = lambda s: F.element_at(F.array(*[F.lit(k) for k in BASE + ADDED]), s["rank"] + 1)
    listed = F.array_join(F.transform(keep, lambda s: F.concat_ws(":", name(s), s["start"].cast("string"), s["end"].cast("string"))), ",")
    return rows.select("doc_id", *[f"n_{k}" for k in BASE], "base_sha256", listed.alias("spans"))
