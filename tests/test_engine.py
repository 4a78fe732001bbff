"""Model, rules, paths, matching, hub, governance and streaming."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from goldenrec import model as md
from goldenrec.functions.paths import attribute_path, convert_unit
from goldenrec.hub import governance as gv
from goldenrec.hub import pipeline as pl
from goldenrec.hub import styles as st
from goldenrec.operators import classify as cl
from goldenrec.operators import match as mt
from goldenrec.operators import measures
from goldenrec.operators import references as rf
from goldenrec.operators import resolve as rs
from goldenrec.operators import rules as ru
from goldenrec.sources import registries as reg
from goldenrec.streaming import intake

SF = "/root/testdata/sf0.001"


def pairs(df, *columns):
    return {tuple(r[c] for c in columns) for r in df.collect()}


def test_metamodel_revisions_and_conformance(spark):
    client = md.RegistryDef("client", (md.Attribute("id", "long", True), md.Attribute("kind", "enum", values=("a", "b")), md.Attribute("tags", "string", array=True), md.Attribute("home", "nested", nested=(md.Attribute("zip", "string"),))))
    m = md.Metamodel((client,))
    new = m.evolve(md.RegistryDef("place", (md.Attribute("name"),), "lookup"))
    assert new.revision == 2 and md.Metamodel.from_json(new.history[0]) == m and md.Metamodel.from_json(new.to_json()).registries == new.registries
    assert client.to_struct()["home"].dataType.fieldNames() == ["zip"]
    df = spark.createDataFrame([("1", "a"), ("x", "c"), (None, None)], "id string, kind string")
    got = [sorted(r["violations"]) for r in md.conform(df, client).orderBy(F.col("kind").asc_nulls_first()).collect()]
    assert got == [["id: required"], [], ["id: type", "kind: enum"]]
    assert new.register_views(spark, {"client": spark.createDataFrame([(1, "a")], "id long, kind string")}) == ["client"]
    assert spark.table("client").columns == ["id", "kind", "tags", "home"]


def test_rules_are_wired_by_ports_and_report_nulls(spark):
    df = spark.createDataFrame([(1, 5.0), (2, None), (3, -1.0)], "id long, x double")
    rules = ru.RuleSet(ru.ValidationRule("twice positive", ("y",), lambda y: y > 0), ru.EnrichmentRule("twice", ("x",), ("y",), compute=lambda x: {"y": x * 2}), ru.ValidationRule("lenient", ("x",), lambda x: x > -5, null_ok=True))
    assert [r.name for r in rules.rules][0] in ("twice", "lenient")
    got = {r["id"]: [e["rule"] for e in r["errors"]] for r in rules.apply(df).collect()}
    assert got == {1: [], 2: ["twice positive"], 3: ["twice positive"]}
    with pytest.raises(ValueError):
        ru.RuleSet(ru.EnrichmentRule("a", ("q",), ("p",), compute=lambda q: {"p": q}), ru.EnrichmentRule("b", ("p",), ("q",), compute=lambda p: {"q": p}))
    rule = ru.register_rule("long name", lambda c: F.length(c) > 3)
    assert ru.user_rule("long name") is rule
    assert pairs(ru.profile(df, "t"), "column_name", "n_nulls", "n_distinct") == {("id", 0, 3), ("x", 1, 2)}


def test_paths(spark):
    df = spark.createDataFrame([(1, [(3, "a", [1, 2]), (9, "b", [3])], ("z",))], "id long, lines array<struct<qty:int,name:string,parts:array<int>>>, home struct<zip:string>")
    one = lambda path: df.select(attribute_path(df, path).alias("v")).first()["v"]
    assert one("lines[qty>5]/name") == ["b"] and one("lines/parts") == [1, 2, 3] and one("home/zip") == "z"
    assert one("lines[1]/name") == "a" and one("lines[qty>=3 and name!='b']/qty") == [3]
    for bad in ("nothing", "home[1]", "lines[qty~3]"):
        with pytest.raises(ValueError):
            attribute_path(df, bad)
    assert df.select(convert_unit(F.lit(2.0), "km", "m")).first()[0] == 2000.0
    with pytest.raises(ValueError):
        convert_unit(F.lit(1.0), "kg", "m")


def test_components_fuzzy_and_learned_matches(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(50, 51)], "left_id long, right_id long")
    got = dict(pairs(mt.components(links), "record_id", "cluster_id"))
    assert got == {**{i: 0 for i in range(31)}, 50: 50, 51: 50}
    names = spark.createDataFrame([(1, "smith"), (2, "smyth"), (3, "jones"), (4, None)], "record_id long, name string")
    assert pairs(mt.match_fuzzy(names, "name", [F.soundex("name")], 1), "left_id", "right_id") == {(1, 2)}
    copies = spark.createDataFrame([(1, "A b"), (2, "a  B!"), (3, None), (4, None)], "record_id long, t string")
    assert mt.match_exact(copies, ["t"]).count() == 0
    assert pairs(mt.match_exact(copies, ["t"], mt.normalised), "record_id", "cluster_id") == {(1, 1), (2, 1)}
    rows = spark.createDataFrame([(i, i + 1, float(i % 2), float(i % 2)) for i in range(40)], "left_id long, right_id long, same double, label double")
    assert measures.measured(rows, "before")["rows"] == 40  # an observation leaves the session what a forest must not hold
    assert mt.MatchModel(["same"]).fit(rows).transform(rows).where("matched").count() == 20
    assert mt.MatchModel(["same"], "forest").fit(rows).transform(rows).where("matched").count() == 20


def test_text_matches_are_exact(spark):
    base = [f"w{i}" for i in range(60)]
    texts = [" ".join(base), " ".join(base[:55] + ["x"] * 5), " ".join(base[:30]), "short text", "short  TEXT!", "", None]
    docs = spark.createDataFrame(list(enumerate(texts)), "record_id long, text string")
    assert pairs(mt.match_text(docs), "left_id", "right_id") == {(0, 1)} == pairs(mt.match_text_lsh(docs), "left_id", "right_id")


def test_vector_bands_find_most_pairs(spark):
    v = mt.match_projection(reg.table(spark, SF, "embeddings").where("vec_id < 200"), "vec_id", {"embedding": F.col("embedding")})
    counts = mt.match_quality(mt.match_vectors(v), mt.match_vectors_bruteforce(v)).first()
    assert counts["fp"] == 0 and counts["tp"] >= 0.95 * (counts["tp"] + counts["fn"])


def test_references_and_trees(spark):
    edges = spark.createDataFrame([(1, "2000-01-01", "2000-03-01", 7), (1, "2000-02-01", "2000-04-01", 8), (2, "2000-01-01", "2000-02-01", 7)], "k long, f string, t string, to_id long").select("k", F.col("f").cast("date").alias("valid_from"), F.col("t").cast("date").alias("valid_to"), "to_id")
    assert [(r["k"], str(r["valid_from"]), r["n_targets"]) for r in rf.check_single_reference(edges, ["k"]).collect()] == [(1, "2000-02-01", 2)]
    nodes = spark.createDataFrame([("a", None), ("b", "a"), ("c", "b"), ("lost", "gone")], "node_id string, parent_id string")
    assert pairs(cl.ancestor_closure(cl.tree_paths(nodes)), "node_id", "ancestor_id", "distance") == {("a", "a", 0), ("b", "b", 0), ("b", "a", 1), ("c", "c", 0), ("c", "b", 1), ("c", "a", 2)}
    chain = spark.createDataFrame([(i, i - 1 if i else None) for i in range(70)], "id long, parent_id long")
    assert pairs(cl.ultimate_parent(chain), "id", "root_id", "depth") == {(i, 0, i) for i in range(70)}
    with pytest.raises(ValueError):
        cl.ultimate_parent(spark.createDataFrame([(1, 2), (2, 1)], "id long, parent_id long"), max_rounds=5)
    sets = spark.createDataFrame([(1, "x", "a"), (1, "x", "b"), (1, "y", "b"), (1, "y", "c")], "golden_id long, source_system string, member string")
    assert rs.resolve_reference_set(sets).first()["members"] == ["b"] and rs.resolve_reference_set(sets, "union").first()["members"] == ["a", "b", "c"]
    assert rs.resolve_reference_set(sets, "record", {"y": 1}).first()["members"] == ["b", "c"]


def test_hubs_and_pipelines(spark):
    df = spark.createDataFrame([(1, 5), (2, None), (3, -5)], "id long, x int")
    hub = st.CentralHub("id")
    hub.load(df)
    with pytest.raises(ValueError):
        hub.load(df)
    branch = pl.Branch(F.col("x") > 0, pl.ForEachRecord({"way": F.lit("then")}), pl.ForEachRecord({"way": F.lit("else")}))
    assert pairs(pl.Pipeline((branch,)).run(df), "id", "way") == {(1, "then"), (2, "else"), (3, "else")}
    job = pl.Job("load", pl.Pipeline(()))
    assert job.run(df, lambda x: None) == "load-1" and job.operation_log(spark).count() == 1
    step = pl.ModelStep(lambda m: m.evolve(md.RegistryDef("r", ())), md.Metamodel())
    assert step.run(df) is df and step.model.revision == 2


class Part:
    def __init__(self, name, *needs, good=True):
        self.name, self.needs, self.good, self.calls = name, needs, good, []

    def init(self):
        self.calls.append("init")

    def configure(self, settings):
        self.calls.append(("configure", settings))

    def start(self):
        self.calls.append("start")

    def verify(self):
        return self.good


def test_modules_boot_in_order():
    a, b = Part("a", "b"), Part("b")
    assert pl.System(a, b).boot({"a": {"n": 1}}) == ["b", "a"] and a.calls == ["init", ("configure", {"n": 1}), "start"]
    for parts in ((Part("a", "a"),), (Part("a", "z"),)):
        with pytest.raises(ValueError):
            pl.System(*parts).order()
    with pytest.raises(RuntimeError):
        pl.System(Part("a", good=False)).boot()


def test_access_audit_and_drafts(spark):
    df = spark.createDataFrame([(1, "x", 10), (2, "y", 20)], "id long, kind string, secret int")
    access = gv.Access().grant("operator", gv.Grant("r", frozenset({"read"}), ("id", "kind"), F.col("kind") == "x"))
    seen = access.authorise("operator", "read", "r", df)
    assert seen.columns == ["id", "kind"] and seen.count() == 1 and access.authorise("administrator", "delete", "r", df) is df
    for role, action in (("operator", "delete"), ("guest", "read")):
        with pytest.raises(PermissionError):
            access.authorise(role, action, "r", df)
    with pytest.raises(ValueError):
        access.grant("operator", gv.Grant("r", frozenset({"fly"})))
    drafts = gv.draft_create(spark, [("d1", "record", "1", '{"kind": "z"}')])
    newer = gv.draft_revise(drafts, spark.createDataFrame([("d1", '{"kind": "w"}')], "draft_id string, payload string"))
    assert newer.count() == 2 and pairs(gv.draft_publish(df, newer, "id", "kind string"), "id", "kind") == {(1, "w"), (2, "y")}


def test_streamed_versions_end_as_the_batch(spark, tmp_path):
    events = reg.table(spark, SF, "events")
    source, store = str(tmp_path / "in"), str(tmp_path / "store")
    for i in range(3):
        events.where(F.col("event_id") % 3 == i).coalesce(1).write.mode("append").parquet(source)
    stream = reg.activity(intake.stream_versions(spark, source, events.schema))
    touched = []
    intake.append_batches(stream, store, str(tmp_path / "cp"), lambda saved, ids, n: touched.append(ids.count())).awaitTermination()
    saved = spark.read.parquet(store).drop("batch")
    columns = ("golden_id", "valid_from", "valid_to", "value_cents", "k")
    assert len(touched) == 3 and pairs(rs.resolve_by_record(saved, {}), *columns) == pairs(rs.resolve_by_record(reg.activity(events), {}), *columns)


def test_stream_reports(spark, tmp_path):
    events = reg.table(spark, SF, "events")
    source = str(tmp_path / "in")
    events.orderBy("ts").coalesce(1).write.parquet(source)

    def run(df, name, mode):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name)

    read = lambda: intake.stream_versions(spark, source, events.schema)
    report = run(intake.window_report(read()), "report", "complete")
    assert report.agg(F.sum("n")).first()[0] == events.count()
    totals = run(intake.running_totals(read()), "totals", "update")
    assert pairs(totals.groupBy("user_id").agg(F.max("n").alias("n")), "user_id", "n") == pairs(events.groupBy("user_id").agg(F.count(F.lit(1)).alias("n")), "user_id", "n")
    assert run(intake.once(read().union(read())), "once", "append").count() == events.count()
    assert run(intake.sessions(read()), "sess", "append").count() > 0
    clicks, buys = read().where("event_type = 'click'"), read().where("event_type = 'purchase'")
    got = pairs(run(intake.attributed(buys, clicks, "6 hours"), "attr", "append"), "purchase_id", "click_id")
    e = events.alias("p").join(events.alias("c"), F.expr("p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 6 HOURS"))
    assert got == pairs(e.select(F.col("p.event_id").alias("purchase_id"), F.col("c.event_id").alias("click_id")), "purchase_id", "click_id")


def test_fuzzy_matches_equal_all_pairs(spark):
    r = random.Random(3)

    def edits(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    words = ["".join(r.choice("abc") for _ in range(r.randint(0, 9))) for _ in range(120)] + [None]
    rows = [(i, w, i % 2) for i, w in enumerate(words)]
    df = spark.createDataFrame(rows, "record_id long, name string, half int")
    for most in (0, 1, 2):
        want = {(i, j) for i, a, p in rows for j, b, q in rows if i < j and p == q and a is not None and b is not None and edits(a, b) <= most}
        assert pairs(mt.match_fuzzy(df, "name", [F.col("half")], most), "left_id", "right_id") == want
