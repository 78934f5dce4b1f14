"""Structure, composition, spaces, maps and the facade on small hand-made data."""

import datetime as dt
import json
import xml.etree.ElementTree as ET

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from elastispark import workloads as wl
from elastispark.functions.expressions import break_even_clients, encounter_table, fee_to_hourly, inside_expr
from elastispark.measures import Cost, stream_cost
from elastispark.model import CLUSTER, SERVICE, TOPOLOGY, UNIT, VM
from elastispark.operators import baselines, joins, pathway, snapshot, som, space, structure
from elastispark.plans.rules import Div, Fold, Keep, Metric, Mul, Rule, RuleError, Sum, cost_rules
from elastispark.service import CollectorDataSource, ControllerSink, Engine
from elastispark.sources.tables import synthetic_load
from elastispark.storage import Repository
from elastispark.streaming import pipelines

XML = """<service id="s"><topology id="t1"><unit id="u1"><vm id="a" cluster="c1"/><vm id="b" cluster="c2"/></unit><unit id="u2"/></topology>
<topology id="t2"><unit id="u3"><machine id="c" cluster="c1"/><vm id="d" cluster="c2"/></unit></topology></service>"""


def at(hour, day=1):
    return dt.datetime(2024, 1, day, hour, tzinfo=dt.UTC)


@pytest.fixture(scope="module")
def tree(spark):
    return structure.read_structure(spark, XML)


def test_structure(spark, tree):
    assert tree.count() == 10 and structure.check_structure(tree).count() == 0
    pairs = {(r[0], r[2]): r[4] for r in structure.closure(tree).collect()}
    assert pairs[("s", "a")] == 3 and pairs[("t1", "b")] == 2 and ("t1", "c") not in pairs
    assert {(r[0], r[2]) for r in structure.closure(tree, via="cluster").collect()} == {("c1", "a"), ("c2", "b"), ("c1", "c"), ("c2", "d")}
    bad = spark.createDataFrame([("s", "x", "x", "RACK", None, None), ("s", "y", "y", UNIT, "gone", None), ("s", "z", "z", TOPOLOGY, "v", None), ("s", "v", "v", VM, None, None), ("s", "v", "v", VM, None, None)], "service_id string, element_id string, name string, level string, parent_id string, cluster_id string")
    assert {r[1] for r in structure.check_structure(bad).collect()} == {"unknown level", "missing parent", "level not under its parent", "repeated id"}
    js = structure.read_structure(spark, json.dumps({"kind": "service", "id": "s", "children": [{"kind": "vm", "id": "m"}]}), "json")
    assert js.count() == 2
    with pytest.raises(ValueError, match="unknown level"):
        structure.read_structure(spark, "<rack id='x'/>")


def test_scaling_intervals(spark, tree):
    changes = spark.createDataFrame([("a", at(3), "add"), ("a", at(6), "remove"), ("b", at(1), "add")], "element_id string, at timestamp, action string")
    spans = {r["element_id"]: (r["valid_from"], r["valid_to"]) for r in structure.apply_scaling(tree, changes).collect()}
    assert spans["a"][1] is not None and spans["b"][1] is None and spans["c"] == (None, None)
    windows = spark.createDataFrame([(at(h),) for h in range(8)], "window_start timestamp")
    valid = structure.as_of(structure.apply_scaling(tree, changes).where("valid_from IS NOT NULL"), windows)
    assert {r[0]: r[1] for r in valid.groupBy("element_id").count().collect()} == {"a": 3, "b": 7}


def test_removed_and_returned_machines(spark, tree):
    """One machine removed long before, another removed and added again, one new: each counts once, and only while it is there."""
    changes = spark.createDataFrame(
        [("b", at(0), "remove", None, None), ("a", at(1), "remove", None, None), ("a", at(2), "add", None, None), ("e", at(3), "add", VM, "u1")],
        "element_id string, at timestamp, action string, level string, parent_id string",
    )
    machines = spark.createDataFrame([(at(h), v, 1.0) for h in range(5) for v in "abe"], "window_start timestamp, element_id string, load double")
    elements = structure.apply_scaling(tree, changes)
    rules = [Rule(UNIT, Metric("load"), Sum("load", VM)), Rule(SERVICE, Metric("load"), Sum("load", VM))]
    levels = snapshot.compose(machines, elements, rules)
    want = {0: 1.0, 2: 1.0, 3: 2.0, 4: 2.0}
    for level in (UNIT, SERVICE):
        assert {r["window_start"].hour: r["load"] for r in levels[level].collect()} == want
    pairs = structure.closure(elements)
    assert pairs.where("ancestor_id = 's' AND descendant_id = 'a'").count() == 2 and pairs.where("descendant_id = 'e'").count() == 3
    texts = {r["window_start"].hour: r["snapshot"] for r in snapshot.snapshot_tree(snapshot.to_long(levels, rules), elements).collect()}
    assert set(texts) == {0, 2, 3, 4} and '"e"' not in texts[2] and '"e"' in texts[3] and '"b"' not in texts[0]
    engine = Engine(spark)
    engine.put_structure(XML)
    engine.put_readings(machines)
    engine.put_rules(rules)
    engine.scale(changes.limit(2))
    engine.scale(changes.where("element_id = 'e' OR (element_id = 'a' AND action = 'add')"))
    got = {r["window_start"].hour: r["value"] for r in engine.long().where("element_id = 's'").collect()}
    assert got == want


def test_structure_that_a_metric_reports(spark, tree, tmp_path):
    """Machine c is reported under u1 for two hours, then under u3 again."""
    reported = spark.createDataFrame([(at(h), "c", "u1" if h < 2 else "u3") for h in range(4)] + [(at(h), "a", "u1") for h in range(4)], "ts timestamp, element_id string, hosted_units string")
    engine = Engine(spark)
    engine.put_structure(XML)
    engine.put_readings(spark.createDataFrame([(at(h), v, 1.0) for h in range(4) for v in "ac"], "window_start timestamp, element_id string, load double"))
    engine.put_rules([Rule(UNIT, Metric("load"), Sum("load", VM)), Rule(SERVICE, Metric("load"), Sum("load", UNIT))])
    engine.detect(reported, gap_seconds=3600)
    got = {(r["window_start"].hour, r["element_id"]): r["value"] for r in engine.long().where("level = 'SERVICE_UNIT'").collect()}
    assert got == {(0, "u1"): 2.0, (1, "u1"): 2.0, (2, "u1"): 1.0, (3, "u1"): 1.0, (2, "u3"): 1.0, (3, "u3"): 1.0}
    engine.put_requirements(space.requirement("s", "load", upper=5.0))
    live = engine.live(f"file://{tmp_path}")
    live(engine.machines, 0)
    assert live.current().where("element_id = 's'").first()["upper"] == 2.0


def test_units_tell_metrics_apart(spark, tree):
    machines = spark.createDataFrame([(at(1), "a", 2.0, 10.0), (at(1), "b", 4.0, 20.0)], "window_start timestamp, element_id string, x double, y double")
    one, other = Metric("load", "a"), Metric("load", "b")
    rules = [Rule(UNIT, one, Sum("x", VM)), Rule(UNIT, other, Sum("y", VM)), Rule(TOPOLOGY, Metric("z"), Fold("SUM", Metric("load", "b"), UNIT))]
    levels = snapshot.compose(machines, tree, rules)
    assert levels[TOPOLOGY].first()["z"] == 30.0
    assert {(r["metric"], r["unit"], r["value"]) for r in snapshot.to_long(levels, rules).where("level = 'SERVICE_UNIT'").collect()} == {("load", "a", 6.0), ("load", "b", 30.0)}
    with pytest.raises(RuleError, match="ambiguous"):
        snapshot.compose(machines, tree, [*rules[:2], Rule(TOPOLOGY, Metric("z"), Sum("load", UNIT))])


def test_live_space_replays_restarts_and_changes(spark, tree, tmp_path):
    """A batch that comes twice, a process that starts anew, changed requirements, structure and rules."""
    rules = [Rule(SERVICE, Metric("load"), Sum("load", VM))]
    part = lambda *rows: spark.createDataFrame([(at(h), "a", float(v)) for h, v in rows], "window_start timestamp, element_id string, load double")
    reqs = lambda limit: space.requirements(spark, space.requirement("s", "load", upper=limit))
    live = pipelines.LiveSpace(spark, f"file://{tmp_path}", tree, rules, reqs(100.0))
    bounds = lambda x: {(r["lower"], r["upper"], r["n_in"], r["n_out"]) for r in x.current().where("element_id = 's'").collect()}
    live(part((1, 1), (2, 5)), 0)
    live(part((3, 9)), 1)
    assert bounds(live) == {(1.0, 9.0, 3, 0)}
    live(part((3, 9)), 1)
    assert bounds(live) == {(1.0, 9.0, 3, 0)}
    again = pipelines.LiveSpace(spark, f"file://{tmp_path}", tree, rules, reqs(100.0))
    again(part((4, 12)), 2)
    assert bounds(again) == {(1.0, 12.0, 4, 0)}
    again.change(reqs=reqs(6.0))
    again(part((5, 3)), 3)
    assert bounds(again) == {(1.0, 5.0, 3, 2)}
    gone = structure.apply_scaling(tree, spark.createDataFrame([("a", at(2), "remove")], "element_id string, at timestamp, action string"))
    again.change(elements=gone)
    assert bounds(again) == {(1.0, 1.0, 1, 0)}
    assert {r["window_start"].hour for r in again.failing().collect()} == set()
    again.change(elements=tree)
    assert {(r["window_start"].hour, r["failed"][0]["value"]) for r in again.failing().collect()} == {(3, 9.0), (4, 12.0)}
    assert bounds(again) == {(1.0, 5.0, 3, 2)}
    again.change(rules=[*rules, Rule(SERVICE, Metric("double"), Mul(Sum("load", VM), 2))])
    again(part((6, 4)), 4)
    assert {r["metric"]: (r["lower"], r["upper"]) for r in again.current().where("element_id = 's'").collect()} == {"load": (1.0, 5.0), "double": (8.0, 8.0)}


def test_controller_gets_the_bounds_that_bind(spark):
    got = []
    sink = ControllerSink(lambda number, rows: got.append((number, [(r["element_id"], r["metric"], r["lower"], r["upper"]) for r in rows.collect()])))
    kind = "element_id string, level string, metric string, lower double, upper double, lower_binds boolean, upper_binds boolean"
    sink(spark.createDataFrame([("e", SERVICE, "m", 1.0, 2.0, True, False), ("e", SERVICE, "k", 1.0, 2.0, False, False)], kind), 7)
    assert got == [(7, [("e", "m", 1.0, None)])]


def test_runs_of_windows_of_any_width(spark):
    long = spark.createDataFrame([(at(0) + dt.timedelta(minutes=15 * i), "e", float(i)) for i in range(8)], "window_start timestamp, element_id string, value double")
    verdicts = long.select("window_start", F.when((F.col("value") >= 2) & (F.col("value") <= 5), "in").otherwise("out").alias("verdict"))
    runs = space.detect(verdicts, width_seconds=900)
    assert sorted(r["value"] for r in space.extract(long, runs, 900).collect()) == [2.0, 3.0, 4.0, 5.0]


def test_structure_files(spark, tree, tmp_path):
    (tmp_path / "s.xml").write_text(XML)
    tree.select("service_id", "element_id", "level", "parent_id", "cluster_id").toPandas().to_csv(tmp_path / "s.csv", index=False)
    (tmp_path / "s.json").write_text(json.dumps({"kind": "service", "id": "s", "children": [{"kind": "topology", "id": "t1"}]}))
    edges = lambda df: {(r["element_id"], r["level"], r["parent_id"]) for r in df.collect()}
    for name in ("s.xml", "s.csv"):
        assert edges(structure.read_structure_file(spark, str(tmp_path / name))) == edges(tree)
    assert edges(structure.read_structure_file(spark, str(tmp_path / "s.json"))) == {("s", SERVICE, None), ("t1", TOPOLOGY, "s")}


def test_two_services_and_their_clusters(spark, tree):
    """Federated trees: services side by side, machines of both in shared clusters."""
    other = structure.read_structure(spark, XML.replace('id="', 'id="x-').replace('cluster="', 'cluster="'))
    both = tree.unionByName(other)
    assert structure.check_structure(both).count() == 0
    machines = spark.createDataFrame([(at(1), v, 1.0) for v in ("a", "b", "c", "x-a", "x-d")], "window_start timestamp, element_id string, load double")
    rules = [Rule(CLUSTER, Metric("load"), Sum("load", VM)), Rule(SERVICE, Metric("load"), Sum("load", VM))]
    levels = snapshot.compose(machines, both, rules)
    assert {r["element_id"]: r["load"] for r in levels[SERVICE].collect()} == {"s": 3.0, "x-s": 2.0}
    assert {r["element_id"]: r["load"] for r in levels[CLUSTER].collect()} == {"c1": 3.0, "c2": 2.0}


def test_streamed_map_equals_the_batch_map(spark, tmp_path):
    rng = np.random.default_rng(3)
    rows = [(e, at(0) + dt.timedelta(hours=h), [float(v) for v in rng.normal(size=2)]) for h in range(40) for e in "ef"]
    df = spark.createDataFrame(rows, "element_id string, window_start timestamp, vector array<double>")
    for i, part in enumerate((df.where("window_start < '2024-01-01 20:00:00'"), df.where("window_start >= '2024-01-01 20:00:00'"))):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "v"))
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "v"))
    last = {r["element_id"]: r for r in pipelines.latest(pipelines.run_to_table(pipelines.stream_som(stream), "som"), ["element_id"]).collect()}
    for e in "ef":
        book = sorted(som.SomPathway().codebook(df.where(F.col("element_id") == e)).collect(), key=lambda r: r["cell"])
        assert last[e]["n"] == 40 and list(last[e]["hits"]) == [r["hits"] for r in book]
        assert np.allclose(np.array(last[e]["weights"]).reshape(100, -1), [r["weights"] for r in book])


def test_collector_streams_its_ticks(spark):
    spark.dataSource.register(CollectorDataSource)
    stream = spark.readStream.format("collector").option("ticks", 25).option("step", 10).load()
    query = stream.writeStream.format("memory").queryName("ticks").start()
    try:
        query.processAllAvailable()
    finally:
        query.stop()
    got = spark.table("ticks")
    assert got.count() == 200 and got.agg(F.max("tick")).first()[0] == 24


def test_costs(spark):
    with Cost(spark) as cost:
        spark.range(10_000).repartition(3).groupBy((F.col("id") % 7).alias("k")).count().collect()
    got = cost.of()
    assert got["seconds"] > 0 and got["stages"] >= 2 and got["shuffle_mb"] > 0 and got["rows_read"] == 10_000
    with Cost(spark) as nothing:
        pass
    assert nothing.of()["stages"] == 0


def test_class_transitions(spark):
    states = spark.createDataFrame([("e", at(h), s) for h, s in enumerate("DDNDDR")], "element_id string, window_start timestamp, state string")
    trans = pathway.transitions(states)
    assert {(r["state"], r["next_state"]): r["n"] for r in trans.collect()} == {("D", "D"): 2, ("D", "N"): 1, ("N", "D"): 1, ("D", "R"): 1}
    seen = pathway.foresee(states, trans).orderBy("window_start").collect()
    assert [r["expected"] for r in seen] == ["D", "D", "D", "D", "D", None] and seen[-1]["next_state"] is None


def test_kmeans_of_each_element(spark):
    rows = [(at(h), e, float(10 * (h % 2) + k)) for h in range(10) for k, e in enumerate("ef")]
    wide = spark.createDataFrame(rows, "window_start timestamp, element_id string, x double")
    got = pathway.KMeansPathway(k=2).fit(wide, pathway.View(("x",))).collect()
    assert sorted((r["element_id"], r["hits"]) for r in got) == [("e", 5), ("e", 5), ("f", 5), ("f", 5)]


def test_compose_small(spark, tree):
    machines = spark.createDataFrame([(at(1), "a", 2.0), (at(1), "b", 4.0), (at(1), "c", 9.0), (at(2), "a", 0.0)], "window_start timestamp, element_id string, load double")
    rules = [Rule(UNIT, Metric("load"), Sum("load", VM)), Rule(TOPOLOGY, Metric("load"), Sum("load", UNIT)), Rule(SERVICE, Metric("share"), Div(Keep("load", TOPOLOGY, "t1"), Sum("load", TOPOLOGY)))]
    levels = snapshot.compose(machines, tree, rules)
    got = {(r[0].hour, r[1]): r["share"] for r in levels[SERVICE].collect()}
    assert got[(at(1).astimezone().hour if False else 1, "s")] == pytest.approx(6 / 15) and got[(2, "s")] is None
    long = snapshot.to_long(levels, rules)
    assert long.where("metric = 'share'").count() == 1
    doc = json.loads(snapshot.snapshot_tree(long, tree).orderBy("window_start").first()["snapshot"])
    ids = lambda node: {node["element_id"]: [ids(c) for c in node["children"]]}
    assert ids(doc) == {"s": [{"t1": [{"u1": [{"a": []}, {"b": []}]}]}, {"t2": [{"u3": [{"c": []}]}]}]}
    top = ET.fromstring(snapshot.snapshot_tree(long, tree, "xml", TOPOLOGY).orderBy("window_start").first()["snapshot"])
    assert [c.get("id") for c in top.findall("element")] == ["t1", "t2"] and not top.findall("element/element")
    clash = [Rule(UNIT, Metric("x"), Keep("load", VM))]
    with pytest.raises(Exception, match="more than one value"):
        snapshot.compose(machines, tree, clash)[UNIT].collect()


def test_space(spark):
    rows = [(150, 20, 0.0032), (100, 5, 0.0048), (200, 60, 0.0024), (160, 90, 0.0045)]
    long = spark.createDataFrame([(at(h), "e", SERVICE, m, float(v)) for h, r in enumerate(rows) for m, v in zip(("clients", "rt", "cost"), r, strict=True)], "window_start timestamp, element_id string, level string, metric string, value double")
    reqs = space.requirements(spark, space.requirement("e", "cost", upper=0.0034))
    gated = space.gate(long, reqs)
    got = {r["metric"]: r for r in space.MinMaxSpace().fit(gated).collect()}
    assert (got["clients"]["lower"], got["clients"]["upper"], got["clients"]["lower_binds"], got["clients"]["upper_binds"]) == (150, 200, True, False)
    assert (got["rt"]["lower"], got["rt"]["upper"], got["rt"]["lower_binds"], got["rt"]["upper_binds"]) == (20, 60, True, True)
    lacking = long.where("NOT (metric = 'cost' AND hour(window_start) = 0)")
    assert {r["verdict"] for r in space.fulfils(space.evaluate(lacking, reqs)).collect()} == {"in", "out", "unknown"}
    assert space.compliance(space.fulfils(space.evaluate(long, reqs))).first()["share"] == 0.5
    refined = space.refine(reqs, space.MinMaxSpace().fit(gated))
    assert refined.count() == 3 and space.inside(gated, space.MinMaxSpace().fit(gated)).where("inside").count() == 2
    halves = [space.MinMaxSpace().fit(gated.where(c)) for c in ("hour(window_start) < 2", "hour(window_start) >= 2")]
    assert sorted(map(str, space.MinMaxSpace().merge(*halves).collect())) == sorted(map(str, space.MinMaxSpace().fit(gated).collect()))
    assert baselines.service_only(gated).count() == 3


def test_bounds_and_runs(spark):
    one = spark.createDataFrame([(1.0, 1.0, 2.0), (2.0, None, 2.0), (None, 0.0, 1.0), (3.0, None, None)], "v double, lo double, hi double")
    assert [r[0] for r in one.select(inside_expr(F.col("v"), F.col("lo"), F.col("hi"))).collect()] == [True, True, None, True]
    assert one.select(inside_expr(F.col("v"), F.col("lo"), F.col("hi"), False, False)).first()[0] is False
    flags = "TTFTTTF"
    verdicts = spark.createDataFrame([(at(h), "in" if f == "T" else "out") for h, f in enumerate(flags)], "window_start timestamp, verdict string")
    assert sorted(r["length"] for r in space.detect(verdicts).collect()) == [2, 3]
    gap = spark.createDataFrame([(at(h), "in") for h in (0, 1, 4, 5, 6)], "window_start timestamp, verdict string")
    assert sorted(r["length"] for r in space.detect(gap).collect()) == [2, 3]
    assert sorted(r["length"] for r in space.detect(gap, gap_windows=3).collect()) == [5]
    assert sorted(r["length"] for r in pipelines.sessions(gap.selectExpr("'s' AS element_id", "*")).collect()) == [2, 3]


def test_fees():
    assert fee_to_hourly(2.5) == 0.0034
    assert break_even_clients(4, 0.12, 0.0034) == 142


def test_som_first_steps():
    m = som.SomPathway()
    weights, hits = m.learn(np.array([[8.0]]))
    grid = weights.reshape(10, 10)
    assert grid[0, 0] == 8 and grid[0, 1] == grid[1, 0] == grid[1, 1] == pytest.approx(8 / 3)
    assert [grid[i] for i in ((0, 2), (1, 2), (2, 0), (2, 1), (2, 2))] == pytest.approx([0.4] * 5) and grid[3, 3] == 0
    weights, hits = m.learn(np.array([[0.0]]), (weights, hits))
    grid = weights.reshape(10, 10)
    assert hits[0] == 1 and hits[3] == 1 and grid[0, 2] == pytest.approx(0.32) and grid[0, 1] == pytest.approx(8 / 3 * 35 / 36) and grid[2, 1] == pytest.approx(0.4 * 35 / 36)


def _plain_som(inputs):
    w, hits = [[0.0] * len(inputs[0]) for _ in range(100)], [0] * 100
    for x in inputs:
        win = min(range(100), key=lambda c: (sum((a - b) ** 2 for a, b in zip(w[c], x, strict=True)) ** 0.5, c))
        hits[win] += 1
        rings = {}
        for c in range(100):
            rings.setdefault(max(abs(c // 10 - win // 10), abs(c % 10 - win % 10)), []).append(c)
        for r in (0, 1, 2):
            for c in rings.get(r, []):
                pull = 1.0 if r == 0 else 1 / r * (1 / r) / len(rings[r])
                w[c] = [a + pull * (b - a) for a, b in zip(w[c], x, strict=True)]
    return w, hits


def test_som_against_plain_version(spark):
    x = np.random.default_rng(0).normal(size=(120, 3)) * [1, 5, 20]
    w, hits = _plain_som(x.tolist())
    df = spark.createDataFrame([("e", i, [float(v) for v in r]) for i, r in enumerate(x)], "element_id string, ord long, vector array<double>").repartition(3)
    book = sorted(som.SomPathway().codebook(df, "ord").collect(), key=lambda r: r["cell"])
    assert [r["hits"] for r in book] == hits and np.allclose([r["weights"] for r in book], w)
    path = som.SomPathway().fit(df, "ord")
    assert path.agg(F.sum("hits"), F.round(F.sum("encounter_rate"), 9)).first() == (120, 1.0)
    assert som.predict(df, path).where("distance IS NULL").count() == 0
    for grid in ("torus", "manhattan"):
        assert som.ring_weights(grid=grid)[0].sum() == pytest.approx(1 + 1 + 0.25)
    half = som.SomPathway().learn(x[60:], som.SomPathway().learn(x[:60]))
    assert half[1].tolist() == hits
    assert som.SomPathway(init="random").learn(x)[1].sum() == 120 and som.SomPathway(recount=True).learn(x)[1].sum() == 120
    weights = som.BatchSomPathway(epochs=3).fit(df, 3)
    assert np.isfinite(weights).all()


@pytest.mark.parametrize(("hits", "want"), [((9, 1, 1, 1), "DNNN"), ((5, 5, 5, 1), "NNNR"), ((10, 5, 5, 0), "DNNR"), ((4, 4), "NN"), ((6, 2), "NN")])
def test_classes(spark, hits, want):
    df = spark.createDataFrame([("e", i, h) for i, h in enumerate(hits)], "element_id string, g int, hits long")
    got = sorted(encounter_table(df, "hits", ["element_id"]).collect(), key=lambda r: r["g"])
    assert "".join(r["class"][0] for r in got) == want


def test_merge_and_missing():
    pdf = pd.DataFrame({"element_id": "e", "cell": [0, 1, 2], "weights": [[1.0], [1.0 + 1e-12], [2.0]], "hits": [3, 4, 0]})
    assert som.merge_groups(pdf)["hits"].tolist() == [7] and len(som.merge_groups(pdf, include_empty=True)) == 2
    assert np.argmin(som.distances(np.array([[1.0, 9.0], [2.0, 0.0]]), np.array([1.1, np.nan]))) == 0


def test_views_and_joins(spark):
    wide = spark.createDataFrame([(at(h), "e", float(h), float(2 * h) if h else None) for h in range(5)], "window_start timestamp, element_id string, x double, y double")
    assert pathway.View(("x", "y")).vectors(wide).count() == 4
    assert pathway.View(("x", "y"), missing="partial").vectors(wide).count() == 5
    top = pathway.View(("x",), scale="minmax").vectors(wide).agg(F.max(F.col("vector")[0]), F.min(F.col("vector")[0])).first()
    assert tuple(top) == (1.0, 0.0)
    line = pathway.LinearPathway().fit(wide, pathway.View(("x", "y"))).first()
    assert (line["n"], line["slope"]) == (4, pytest.approx(2.0))
    left = spark.createDataFrame([("k", at(3)), ("k", at(9))], "k string, t timestamp")
    right = spark.createDataFrame([("k", at(2), 5.0), ("k", at(4), 6.0)], "k string, t timestamp, v double")
    assert [r["v"] for r in joins.as_of_join(left, right, "k", "t", "v").orderBy("t").collect()] == [5.0, 6.0]
    assert [r["v"] for r in joins.as_of_join(left, right, "k", "t", "v", 7200).orderBy("t").collect()] == [5.0, None]


def test_facade_repository_and_collector(spark, tree, tmp_path):
    machines = spark.createDataFrame([(at(h), v, float(h + 1), float(10 * h)) for h in range(4) for v in "abcd"], "window_start timestamp, element_id string, activeConnections double, cpuUsage double")
    engine = Engine(spark)
    engine.put_structure(XML)
    engine.put_readings(machines)
    engine.put_rules(cost_rules("u1", "t1"))
    engine.put_requirements(space.requirement("s", "costPerClientHour", upper=0.1))
    assert {r["level"] for r in engine.metrics().where("metric = 'costPerClientHour'").collect()} == {SERVICE, TOPOLOGY}
    bounds = [json.loads(x) for x in engine.space_json("s")]
    assert next(b for b in bounds if b["metric"] == "numberOfClients")["lower"] == 6
    assert json.loads(engine.snapshot_json("2024-01-01 02:00:00"))["element_id"] == "s" and ET.fromstring(engine.snapshot_xml("2024-01-01 02:00:00")).get("id") == "s"
    assert engine.pathway_json("s", SERVICE, ("costPerClientHour",)) and json.loads(engine.rules_json())
    assert engine.derived_requirements().count() > 0 and engine.drill_down().count() > 0
    engine.put_pathway(SERVICE, "bins", pathway.HistogramPathway(), pathway.View(("numberOfClients",)))
    assert engine.functions() == {SERVICE: ["bins"]} and engine.all_pathways().count() > 0
    with pytest.raises(ValueError):
        engine.put_rules([Rule(UNIT, Metric("q"), Sum("nothing", VM))])
    repo = Repository(spark, str(tmp_path))
    repo.write(engine.long(), "snapshot")
    repo.write(engine.long(), "snapshot")
    assert repo.read("snapshot").count() == engine.long().count()
    spark.dataSource.register(CollectorDataSource)
    assert spark.read.format("collector").option("rows", 50).load().count() == 50
    load = synthetic_load(spark, 720).agg(F.max("clients"), F.min("clients")).first()
    assert load[0] == 350 and load[1] < 55


def test_late_rows_are_dropped_after_the_watermark(spark, tmp_path):
    kind = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    for i, hours in enumerate(([1, 2, 6], [5.6], [1.5], [9])):
        rows = [(100 * i + k, at(0) + dt.timedelta(hours=h), 1, "click", 1.0, '{"k": 1}') for k, h in enumerate(hours)]
        spark.createDataFrame(rows, kind).coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
    stream = pipelines.stream_machine_snapshots(pipelines.stream_events(spark, str(tmp_path / "events.parquet")), exact_once_ids=True)
    ran = []
    done = pipelines.latest(pipelines.run_to_table(stream, "late", progress=ran), ["window_start", "element_id"])
    # A batch drops what is behind the watermark of the batch before: 5:00 when the reading of 1:30 comes.
    assert done.agg(F.sum("throughput")).first()[0] == 5.0
    cost = stream_cost(ran[0])
    assert (cost["late_rows"], cost["rows"]) == (1, 6) and cost["state_rows"] > 0


def test_reference_behaviour(spark):
    """On a rising and falling load, one wish on cost gives binding lower bounds on clients and throughput and a binding upper one on response time."""
    got = {r["metric"]: r for r in wl.learnt_space(spark, "/root/testdata/sf0.1", 0.25, load=True).where("element_id = 'event_processing'").collect()}
    assert (got["numberOfClients"]["lower"], got["numberOfClients"]["upper"]) == (10, 38) and got["numberOfClients"]["lower_binds"]
    assert (got["throughput"]["lower"], got["throughput"]["upper"]) == (5, 72) and got["throughput"]["lower_binds"]
    assert got["responseTime"]["upper_binds"] and not got["responseTime"]["lower_binds"]
    share = space.compliance(wl.verdicts(spark, "/root/testdata/sf0.1", 0.41, load=True)).first()
    assert (share["inside"], share["judged"]) == (522, 720)


def test_periods_and_registered_functions(spark):
    """Ends are exclusive, open periods hold to the end, overlaps give both, other keys and nulls give none."""
    left = spark.createDataFrame([("a", at(0)), ("a", at(5)), ("a", at(12, 3)), ("b", at(5)), (None, at(5)), ("a", None)], "k string, t timestamp")
    periods = spark.createDataFrame([("a", at(0), at(5), 1), ("a", at(4), None, 2), ("c", at(0), None, 3), ("a", at(18, 4), None, 4)], "k string, f timestamp, u timestamp, v int")
    for seconds in (3600, 86_400):
        got = joins.interval_join(left, periods, "k", "t", "f", "u", seconds).select(F.date_format("t", "d H").alias("t"), "v").collect()
        assert sorted((r["t"], r["v"]) for r in got) == [("1 0", 1), ("1 5", 2), ("3 12", 2)]
    assert joins.interval_join(left.limit(0), periods, "k", "t", "f", "u").count() == 0
    with pytest.raises(ValueError):
        pathway.evaluate_pathways({}, {"VM": []})


def test_chunked_map_keeps_all_hits(spark):
    rows = spark.createDataFrame([("e", at(h), [float(h % 3)]) for h in range(24)], "element_id string, window_start timestamp, vector array<double>")
    merged = som.SomPathway().chunked(rows, F.floor(F.hour("window_start") / 8), 0.5)
    whole = som.SomPathway().fit(rows)
    assert merged.agg(F.sum("hits")).first()[0] == whole.agg(F.sum("hits")).first()[0] == 24
    assert {r["element_id"] for r in merged.collect()} == {"e"}


MAPS = {
    "som_service_cost": (SERVICE, None, ("costPerClientHour",)),
    "som_event_processing": (TOPOLOGY, "event_processing", ("numberOfClients", "responseTime", "throughput", "costPerHour")),
    "som_data_controller": (UNIT, "data_controller", ("writeLatency", "cpuUsage")),
}


@pytest.mark.parametrize("name", MAPS)
def test_registered_maps_against_a_plain_version(spark, sf_dir, name):
    """Each map query over its whole level, row by row: groups, hits, rates, deviations and classes."""
    level, element, metrics = MAPS[name]
    rows = wl.pilot(spark, sf_dir, load=True).levels[level]
    rows = rows.where(F.col("element_id") == element) if element else rows
    inputs = [[r[m] for m in metrics] for r in rows.dropna(subset=list(metrics)).orderBy("window_start").collect()]
    w, hits = _plain_som(inputs)
    groups = []
    for c in range(100):
        for g in groups:
            if max(abs(a - b) for a, b in zip(w[g[0]], w[c], strict=True)) <= 1e-9:
                g.append(c)
                break
        else:
            groups.append([c])
    found = [(g[0], sum(hits[c] for c in g)) for g in groups if sum(hits[c] for c in g)]
    mean = len(inputs) / len(found)
    aad = sum(abs(n - mean) for _, n in found) / len(found)
    want = sorted((g, n, round(n / len(inputs), 6), "DOMINANT" if n - mean > aad else "RARE" if n - mean < -aad else "NON-DOMINANT") for g, n in found)
    got = sorted((r["group_id"], r["hits"], r["encounter_rate"], r["class"]) for r in entry.queries()[name](spark, sf_dir).collect())
    assert got == want


def test_lag_of_a_constant(spark):
    """A value that never changes has no correlation: NaN, not an error; an element without pairs has no row."""
    rows = [("a", at(h), 8.0, float(h)) for h in range(5)] + [("b", at(h), float(h), 2.0 * h) for h in range(5)] + [("c", at(0), 1.0, 1.0)]
    wide = spark.createDataFrame(rows, "element_id string, window_start timestamp, x double, y double")
    got = {r["element_id"]: (r["n"], r["corr"]) for r in pathway.lagged(wide, "x", "y", 2).collect()}
    assert set(got) == {"a", "b"}
    assert got["a"][0] == 3 and np.isnan(got["a"][1])
    assert got["b"] == (3, pytest.approx(1.0))


def test_registered_relations_of_constants(spark):
    """Relations registered for a level, where one metric is the same in every window: a row for each, none fails."""
    wide = spark.createDataFrame([("a", at(h), 8.0, float(h)) for h in range(4)], "element_id string, window_start timestamp, vms double, cpu double")
    views = [("up", pathway.LinearPathway(), pathway.View(("vms", "cpu"))), ("down", pathway.LinearPathway(), pathway.View(("cpu", "vms")))]
    rows = pathway.evaluate_pathways({UNIT: wide}, {UNIT: views}).collect()
    assert sorted((r["function"], json.loads(r["row"])["corr"]) for r in rows) == [("down", "NaN"), ("up", "NaN")]


def test_line_of_a_constant(spark):
    rows = [("a", at(h), 8.0, float(h), None) for h in range(4)]
    wide = spark.createDataFrame(rows, "element_id string, window_start timestamp, x double, y double, z double")
    got = {(r["x"], r["y"]): r for r in pathway.LinearPathway().fit(wide, pathway.View(("x", "y", "z"))).collect()}
    up, none = got["x", "y"], got["x", "z"]
    assert up["n"] == 4 and np.isnan(up["corr"]) and np.isnan(up["slope"]) and up["intercept"] is None and up["r2"] is None
    assert (none["n"], none["corr"], none["slope"]) == (0, None, None)
    down = pathway.LinearPathway().fit(wide, pathway.View(("y", "x"))).first()
    assert np.isnan(down["corr"]) and (down["slope"], down["intercept"], down["r2"]) == (0.0, 8.0, 1.0)


def test_line_of_a_constant_in_parts(spark):
    """The line of a constant is level, and over one there is none, however the rows are dealt."""
    wide = spark.range(0, 94, 1, 2).select(F.lit("a").alias("element_id"), F.col("id").cast("double").alias("clients"), F.lit(24.0).alias("vms"), F.lit(2.88).alias("cost"))
    up, other, down = (pathway.LinearPathway().fit(wide, pathway.View(v)).first() for v in (("clients", "vms"), ("cost", "vms"), ("vms", "clients")))
    assert np.isnan(up["corr"]) and (up["slope"], up["intercept"], up["r2"]) == (0.0, 24.0, 1.0)
    for none in (other, down):
        assert np.isnan(none["corr"]) and np.isnan(none["slope"]) and (none["n"], none["intercept"], none["r2"]) == (94, None, None)


def test_dependency_pairs_of_constants(spark):
    """Pairs with a constant stay, before all others, as their SQL orders NaN."""
    rows = [("a", at(h), float(h), 8.0, float(h * h)) for h in range(4)]
    wide = spark.createDataFrame(rows, "element_id string, window_start timestamp, clients double, vms double, cost double")
    pairs = pathway.dependency_pairs(wide, pathway.View(("clients", "cost", "vms")), {"clients": "quality", "vms": "resource", "cost": "cost"})
    assert [(r["x"], r["y"], r["strength"]) for r in pairs.orderBy("strength").collect()] == [("clients", "vms", 1), ("cost", "vms", 2), ("clients", "cost", 3)]


def test_dependency_pairs_of_constants_in_parts(spark):
    """A constant is one however its rows are dealt: deviations of 24.0 merged from parts of 47 rows are not zero."""
    wide = spark.range(0, 94, 1, 2).select(F.lit("a").alias("element_id"), F.col("id").cast("double").alias("clients"), F.lit(24.0).alias("vms"), (F.col("id") * F.col("id")).cast("double").alias("cost"))
    pairs = pathway.dependency_pairs(wide, pathway.View(("clients", "cost", "vms")), {"clients": "quality", "vms": "resource", "cost": "cost"})
    got = [(r["x"], r["y"], np.isnan(r["corr"])) for r in pairs.orderBy("strength").collect()]
    assert got == [("clients", "vms", True), ("cost", "vms", True), ("clients", "cost", False)]


def test_map_quality_over_arrays(spark):
    """Errors and purity as a plain version gives them; rows without a vector do not count, and no literal holds the codebook."""
    rng = np.random.default_rng(5)
    codes, x, labels = rng.random((12, 3)), rng.random((200, 3)), rng.integers(0, 4, 200)
    codes[7] = codes[2]
    rows = spark.createDataFrame([(v.tolist(), int(n)) for v, n in zip(x, labels, strict=True)] + [(None, 1)] * 50, "vector array<double>, label int")
    got = som.som_quality(rows.repartition(3), codes.tolist(), 4, "label")
    far = np.sqrt(((x[:, None] - codes[None]) ** 2).sum(axis=2))
    order = far.argsort(axis=1, kind="stable")
    a, b = order[:, 0], order[:, 1]
    apart = (abs(a // 4 - b // 4) > 1) | (abs(a % 4 - b % 4) > 1)
    pure = sum(np.bincount(labels[a == c]).max() for c in np.unique(a)) / len(x)
    assert tuple(got.first()) == pytest.approx((far.min(axis=1).mean(), apart.mean(), pure))
    assert "zip_with" not in got._jdf.queryExecution().toString()
    assert som.som_quality(rows, codes.tolist(), 4).columns == ["quantisation_error", "topographic_error"]


def test_batch_map_of_tasks_without_vectors(spark):
    """The map is that of a plain version, though tasks have no rows, or none with a vector."""
    rng = np.random.default_rng(3)
    x = rng.random((40, 3))
    kind = "vector array<double>"
    rows = spark.createDataFrame([(v.tolist(),) for v in x], kind).coalesce(1).unionAll(spark.createDataFrame([(None,)] * 4, kind)).unionAll(spark.createDataFrame([], kind))
    w = np.random.default_rng(1).random((100, 3)) * x.max(axis=0)
    y, c = np.divmod(np.arange(100), 10)
    far = (y[:, None] - y) ** 2 + (c[:, None] - c) ** 2
    for epoch in range(3):
        near = np.exp(-far / (2 * max(0.5, 2.0 * (1 - epoch / 3)) ** 2))[:, ((x[:, None] - w[None]) ** 2).sum(axis=2).argmin(axis=1)]
        mass = near.sum(axis=1)
        w = np.where(mass[:, None] > 1e-12, near @ x / np.maximum(mass, 1e-12)[:, None], w)
    assert som.BatchSomPathway(epochs=3).fit(rows, 3) == pytest.approx(w)
    assert not som.BatchSomPathway(epochs=3).fit(rows.where("vector IS NULL"), 3).any()


def test_purity_of_a_row_group_read_in_many_tasks(spark, sf_dir):
    """One row group stands in one task; those of the other parts of its file have no vector, and change nothing."""
    run = entry.queries()["som_embeddings_purity"]
    want, held = run(spark, sf_dir).first(), "spark.sql.files.maxPartitionBytes"
    spark.conf.set(held, "32k")
    try:
        assert spark.read.parquet(f"{sf_dir}/embeddings.parquet").rdd.getNumPartitions() > 4
        got = run(spark, sf_dir).first()
    finally:
        spark.conf.unset(held)
    assert tuple(got) == pytest.approx(tuple(want), abs=1e-5)


def test_stream_counts_clients_exactly(spark, tmp_path):
    """Large windows, whose sketches of clients miss by more than 15 % here and there: every count is exact."""
    import duckdb

    made = spark.range(60_000).select(F.col("id").alias("event_id"), (F.lit("2024-01-01 00:00:00").cast("timestamp_ntz") + F.make_dt_interval(secs=(F.col("id") * 30).cast("decimal(18,6)"))).alias("ts"), F.pmod(F.xxhash64("id"), F.lit(400)).alias("user_id"), F.lit("view").alias("event_type"), F.lit(1.5).alias("value"), F.lit('{"k": 7}').alias("props"))
    made.coalesce(1).write.parquet(str(tmp_path / "made"))
    duckdb.sql(f"COPY (FROM read_parquet('{tmp_path}/made/*.parquet')) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    got = entry.queries()["stream_snapshot_parity"](spark, str(tmp_path))
    assert got.count() == 500 * 8 and got.where("NOT clients_near").isEmpty()


@pytest.mark.parametrize("name", [
    "break_even_clients", "compose_cluster_level", "compose_cost_client_hour", "compose_cost_client_topology", "elements_with_requirement", "pathway_finer_classes",
    "pathway_histogram_classes", "rule_targets_missing", "situation_share_cpu", "som_assign_fixed_codebook", "som_chunked_merge", "som_random_init",
])
def test_query_reads_the_events(spark, sf_dir, name):
    """Also when the session has stored the snapshots for another query."""
    wl.pilot(spark, sf_dir), wl.pilot(spark, sf_dir, True)
    n = spark.read.parquet(f"{sf_dir}/events.parquet").count()
    with Cost(spark) as cost:
        entry.queries()[name](spark, sf_dir).collect()
    assert cost.of()["rows_read"] >= n
