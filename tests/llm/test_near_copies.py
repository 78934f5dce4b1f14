"""The pipeline's near-copy stage against all pairs compared by their whole shingle sets."""

import random

import brute
import corpus_pipeline
import numpy as np
from elastispark.llm import near_copies


def shingles(text):
    w = brute.words(brute.lower(text))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def keepers(rows):
    """rows: (doc_id, text) -> the smallest id of each component of pairs with Jaccard >= 0.8."""
    sets, root = {d: shingles(t) for d, t in rows}, {d: d for d, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids, pairs = sorted(sets), 0
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if 10 * len(sets[a] & sets[b]) >= 8 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y], pairs = x, pairs + 1
    return {find(d) for d in ids}, pairs


def edited(words, n, dice):
    out = list(words)
    for at in dice.sample(range(len(out)), n):
        out[at] = f"edit{dice.random()}"
    return " ".join(out)


def stage(spark, rows):
    df = spark.createDataFrame([(d, t, "en", "a") for d, t in rows], "doc_id long, text string, lang string, source string").repartition(4)
    out = corpus_pipeline.near_duplicates(spark, df, "")
    assert out.columns == df.columns
    got = [r["doc_id"] for r in out.collect()]
    assert len(got) == len(set(got))
    return set(got)


def test_edited_copies(spark):
    dice, rows = random.Random(1), []
    for base in range(40):
        words = [f"w{dice.randrange(5000)}" for _ in range(dice.choice([6, 40, 200, 600]))]
        for copy in range(4):
            # 1 to 7 edits in 200 words: Jaccard of about 0.95 to 0.7.
            rows.append((10 * base + copy, edited(words, copy and dice.randint(0, max(1, len(words) * copy // 80)), dice)))
    want, pairs = keepers(rows)
    assert pairs > 40 and len(want) > 60
    assert stage(spark, rows) == want


def test_common_passage_and_large_group(spark):
    dice = random.Random(2)
    passage = " ".join(f"p{i}" for i in range(60))
    # Texts that share no more than a passage, and texts that are little else.
    rows = [(i, passage + " " + " ".join(f"w{dice.randrange(10**6)}" for _ in range(dice.choice([8, 20, 200])))) for i in range(150)]
    words = [f"q{i}" for i in range(150)]
    rows += [(1000 + i, edited(words, dice.randint(0, 5), dice)) for i in range(150)]
    want, pairs = keepers(rows)
    assert pairs > 300 and len(want) > 60
    assert stage(spark, rows) == want


def test_odd_rows(spark, odd, none):
    left = near_copies.keep_one(odd)
    assert left.columns == odd.columns and near_copies.keep_one(none).count() == 0
    # Rows 1, 2, 2 differ from no other in their shingles; 3, 4, 5 and a null row have no words.
    assert sorted(r["doc_id"] or -1 for r in left.collect()) == [-1, 1, 3, 6, 7, 8, 9, 10, 11]


def test_repeated_rows_without_id_leave_one(spark):
    rows = [(None, "a b c d e f g"), (None, "a b c d e f g"), (7, "x"), (7, "x"), (7, "y")]
    left = near_copies.keep_one(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted((r["doc_id"] or -1, r["text"]) for r in left.collect()) == [(-1, "a b c d e f g"), (7, "x"), (7, "y")]


def scanned(fp):
    """Leaders with the rows that each takes, and the comparisons of a scan of all that is left for each."""
    rest, found, compared = list(range(len(fp))), [], 0
    while len(rest) > 1:
        lead = rest[0]
        if len(found) < near_copies.MEDIANS:
            middle = sum(1 << b for b in range(64) if 2 * sum(fp[i] >> b & 1 for i in rest) > len(rest))
            lead = min(rest, key=lambda i: ((fp[i] ^ middle).bit_count(), i))
        rest.remove(lead)
        compared += len(rest)
        near = [i for i in rest if (fp[i] ^ fp[lead]).bit_count() <= near_copies.RADIUS]
        rest = [i for i in rest if i not in near]
        found.append((lead, near))
    return found, compared


def test_leaders_search_a_tree(monkeypatch):
    """A shard of more than a leaf is searched along the edges of BK-trees: the result is that of a scan, with less compared in groups."""
    dice, trees = random.Random(4), []

    class Watched(near_copies.BKTree):
        def __init__(self, *args):
            super().__init__(*args)
            trees.append(self)

    monkeypatch.setattr(near_copies, "BKTree", Watched)
    for bases in (1, 2, 12, 300):
        middles = [dice.getrandbits(64) for _ in range(bases)]
        middles += [(1 << 64) - 1 - m for m in middles[:6]]
        fp = [dice.choice(middles) for _ in range(300)]
        for i in range(0, 300, 2):  # half of the rows share a fingerprint with others
            for bit in dice.sample(range(64), 4):
                fp[i] ^= 1 << bit
        want, compared = scanned(fp)
        trees.clear()
        got = list(near_copies._led({"fp": np.array(fp, np.uint64).view(np.int64)}))
        taken = [(int(i[0]), sorted(j.tolist())) for i, j in got if len(i)]
        assert taken == [(lead, near) for lead, near in want if near]
        assert sum(t.nodes for t in trees) > 0
        # Groups far apart are passed by; keys that have nothing in common lie about 32 bits apart, where no edge is cut off.
        assert bases == 300 or sum(t.compared for t in trees) < compared
    assert [(i.tolist(), j.tolist()) for i, j in near_copies._led({"fp": np.array([5, 5, 9])})] == [([0, 0], [1, 2]), ([1], [2])]
