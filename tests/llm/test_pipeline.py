"""The pipeline's stages, and their rows against the operators' plain versions."""

import brute
import corpus_pipeline
from elastispark.llm import common, mixing, secrets, sharding
from test_near_copies import keepers


def test_stages(spark, sf_dir, docs):
    now = docs
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, sf_dir).persist()
        before = {r["doc_id"] for r in now.select("doc_id").collect()}
        after = [r["doc_id"] for r in out.select("doc_id").collect()]
        assert set(after) <= before and after
        if name != "shards":
            assert out.columns == docs.columns
        text = {r["doc_id"]: r["text"] for r in now.collect()}
        if name == "quality":
            assert not any(brute.quality(text[d])[5] for d in after)
        elif name == "near_duplicates":
            assert set(after) == keepers(list(text.items()))[0] and len(after) == len(set(after))
        elif name == "decontamination":
            bench = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
            assert set(after) == {d for d, x in brute.leaks(list(text.items()), bench).items() if not x[4]}
        elif name == "mix":
            assert max(after.count(d) for d in set(after)) <= 2
            taken = {r["doc_id"]: r["taken"] for r in mixing.mix(now).collect()}
            words = sum(len(brute.words(text[d])) for d in after)
            assert abs(words - sum(taken.values())) < 0.1 * words
        else:
            assert len(after) == now.count()
            assert sorted(map(tuple, out.select("doc_id", "shard").collect())) == sorted(map(tuple, sharding.assignment(now).select("doc_id", "shard").collect()))
        now = out
    assert corpus_pipeline.run(spark, sf_dir).count() == now.count()


def test_stages_on_odd_rows_and_empty_tables(spark, sf_dir, odd, none):
    """Nulls, texts without words, repeated rows, rows without an id, columns that clash, no rows at all."""
    now = odd
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, sf_dir)
        nothing = stage(spark, none, sf_dir)
        if name == "shards":
            assert set(now.columns) - {"size"} <= set(out.columns) and out.count() == now.count()
        else:
            assert out.columns == now.columns and nothing.columns == none.columns
        assert nothing.count() == 0
        source = {(r["doc_id"], r["text"]) for r in now.collect()}
        assert {(r["doc_id"], r["text"]) for r in out.collect()} <= source
        now = spark.createDataFrame(out.select(*odd.columns).collect(), odd.schema) if name != "shards" else out
    # Each stage by itself, on all the odd rows.
    of = lambda name: [r["doc_id"] for r in dict(corpus_pipeline.STAGES)[name](spark, odd, sf_dir).collect()]
    assert not {3, 4, 5} & set(of("quality")) and of("quality").count(2) == 2
    near = of("near_duplicates")
    assert sorted(x or -1 for x in near) == [-1, 1, 3, 6, 7, 8, 9, 10, 11]
    assert len(of("decontamination")) == odd.count()
    assert not {3, 4, 5} & set(of("mix")) and max(of("mix").count(x) for x in (1, 6, 7)) <= 2
    assert len(of("shards")) == odd.count()


def test_stages_beyond_the_broadcast_of_ids(spark, sf_dir, docs, odd, monkeypatch):
    """Where ids are too many to broadcast the results are the same."""
    for df in (docs.limit(150), odd):
        small = {}
        for few in (common.FEW, 0):
            monkeypatch.setattr(common, "FEW", few)
            got = {name: sorted(str(tuple(r)) for r in stage(spark, df, sf_dir).collect()) for name, stage in corpus_pipeline.STAGES[:4] if name != "mix"}
            found = secrets.scan_all(df)
            got["ledger"] = sorted(str(tuple(r)) for r in found.collect())
            assert small.setdefault("all", got) == got
