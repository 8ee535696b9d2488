import pytest
from pyspark.sql import functions as F

from tuplescout.functions import udfs
from tuplescout.operators import assist, baselines, measures
from tuplescout.operators.surroundings import DisconnectedExample, around, discover, drop_bystanders, hops, keep_connected, weigh
from tuplescout.plans.explore import witnesses
from tuplescout.sources import readers
from tuplescout.sources.graph import DataGraph, graph_of, read_property, write_vertical
from tuplescout.workloads.intents import discovered, example, fixed, scenario, search, viewing

SCHEMA = "subj string, prop string, obj string"


def graph(spark, rows):
    return DataGraph.from_triples(spark.createDataFrame(rows, SCHEMA))


def named(g, df):
    return {(r.subj, r.prop, r.obj) for r in g.named(df, "subj", "obj").collect()}


def around_names(g, names, d, **options):
    ids = [g.node_id(n) for n in names]
    h, e = around(g, ids, d, **options)
    return ids, h, e


def test_bystanders_at_a_shared_country(spark):
    g = graph(spark, [*((f"p{i}", "citizen_of", "c") for i in (1, 2, 3, 4)), ("p1", "at", "s1"), ("p1", "holds", "z"), ("p2", "holds", "z")])
    ids, h, e = around_names(g, ["p1", "s1"], 2)
    assert len(named(g, e)) == 7
    kept = named(g, keep_connected(drop_bystanders(e, h, 2, 2), ids, 2))
    assert kept == {("p1", "citizen_of", "c"), ("p1", "at", "s1"), ("p1", "holds", "z")}
    _, _, fused = around_names(g, ["p1", "s1"], 2, fused=True)
    assert kept <= named(g, fused)


def test_hops_options(spark):
    g = graph(spark, [("a", "p", "b"), ("b", "p", "c"), ("x", "p", "b"), ("c", "q", "d")])
    near = lambda **o: {r.node: list(r.h) for r in g.named(hops(g, [g.node_id("a")], 2, **o), "node").collect()}
    assert near() == {"a": [0], "b": [1], "c": [2], "x": [2]}
    assert near(direction="out") == {"a": [0], "b": [1], "c": [2]}
    assert near(hub_cap=2) == {"a": [0], "b": [1]}
    assert near(labels=["q"]) == {"a": [0]}
    with pytest.raises(ValueError):
        hops(g, [g.node_id("a")], 0)


def test_surroundings_grow_with_d(spark, sf):
    g = graph_of(spark, sf)
    _, h1, e1 = around_names(g, ["customer:0", "nation:2"], 1)
    _, h2, e2 = around_names(g, ["customer:0", "nation:2"], 2)
    assert e1.exceptAll(e2).isEmpty() and e2.count() > e1.count()
    kept = drop_bystanders(e2, h2, 2, 2)
    assert kept.exceptAll(e2).isEmpty() and kept.count() < e2.count()


def test_weights_move_as_the_formula_says(spark):
    g = graph(spark, [("a", "rare", "b"), ("a", "common", "c"), *((f"x{i}", "common", f"y{i}") for i in range(6)), ("a", "busy", "e"), ("a", "busy", "f"), ("c", "rare2", "d")])
    ids, h, e = around_names(g, ["a"], 2)
    w = {(r.subj, r.prop, r.obj): r for r in g.named(weigh(g, e, h, 1), "subj", "obj").collect()}
    assert w["a", "rare", "b"].weight > w["a", "common", "c"].weight  # rarer label
    assert w["a", "busy", "e"].participation == 2 and w["a", "rare", "b"].participation == 1
    assert w["c", "rare2", "d"].depth == 2 and w["c", "rare2", "d"].weight == pytest.approx(w["a", "rare", "b"].weight / 4)
    flat = weigh(g, e, h, 1, factors=())
    assert {r.weight for r in flat.collect()} == {1.0}
    single = graph(spark, [("a", "p", "b")])
    ids, h, e = around_names(single, ["a"], 1)
    assert weigh(single, e, h, 1).first().weight == 0.0
    assert weigh(g, *around_names(g, ["a"], 2)[:0:-1], 1, role="any").count() == len(w)


def test_duplicates_and_nulls_are_no_edges(spark):
    rows = [("a", "p", "b")] * 3 + [(None, "p", "b"), ("a", "p", None), ("b", "p", "a")]
    assert graph(spark, rows).counts() == {"p": 2}


def test_vertical_layout_joins_without_exchange(spark, sf):
    g = graph_of(spark, sf)
    write_vertical(g, "layout", 4)
    a, b = read_property(spark, "layout", "placed_by"), read_property(spark, "layout", "order_supplier")
    assert a.count() == g.edges("placed_by").count()
    joined = a.hint("merge").join(b.withColumnRenamed("obj", "s"), "subj")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString().split("Final Plan")[-1]
    assert read_property(spark, "layout", "placed_by", "obj").count() == a.count()
    for end in ("subj", "obj"):
        spark.sql(f"DROP TABLE layout_by_{end}")


def test_pushdown_reads_two_columns(spark, sf):
    plan = DataGraph.from_tables(spark, sf).edges("customer_nation")._jdf.queryExecution().executedPlan().toString()
    assert "c_acctbal" not in plan and "IsNotNull(c_custkey)" in plan


def test_scenarios_and_viewing(spark, sf):
    r = scenario("W-B", spark, sf, m=4, k=5, budget={"jobs": 8})
    assert len(r.rows) == 5 and all(a[1].startswith("nation:") for a, _, _ in r.rows)
    seen = viewing(fixed("W-KEY", spark, sf, 5), [1])
    assert seen["intent"].count() == 3 and seen["witnesses"].count() >= 1 and seen["explain"].count() == 5
    with pytest.raises(ValueError):
        search(graph_of(spark, sf), [["customer:0"], ["customer:0", "nation:2"]])


def test_discovery_keeps_to_the_intent_rules(spark, sf):
    g = graph_of(spark, sf)
    for strategy in ("grow", "split"):
        i = discovered(g, example(sf, "W-KEY"), m=6, strategy=strategy)
        assert i.arity == 2 and len(i.edges) <= 6 and i.nodes[:2] == tuple(example(sf, "W-KEY"))
    assert discover(g, [g.node_id("customer:0")], 1, "none").count() >= discover(g, [g.node_id("customer:0")], 1).count()


def test_suggest_card_workspace(spark, sf):
    names = spark.createDataFrame([("k:1", "k", "Mara Quillfeather"), ("k:2", "k", "mara quillon"), ("k:3", "k", "Qui Mara"), ("k:4", "l", "Ann"), ("k:5", "l", "anna"), ("k:6", "k", "ann")], "node string, kind string, name string")
    assert [r.node for r in assist.suggest(names, "mara quil").collect()] == ["k:1", "k:2"]
    assert {r.node for r in assist.suggest(names, "ann").collect()} == {"k:4", "k:5", "k:6"}
    assert assist.suggest(names, " ").count() == 0
    degrees = spark.createDataFrame([("k:2", 9), ("k:1", 3)], "node string, degree int")
    assert [r.node for r in assist.suggest(names, "mara quil", degrees=degrees).collect()] == ["k:2", "k:1"]
    assert assist.disambiguate(names, "Ann").count() == 2
    assert {r.attribute for r in assist.card(spark, sf, "customer:0").collect()} >= {"c_name", "c_nationkey"}
    w = assist.Workspace(graph_of(spark, sf)).add("customer:0", "nation:2").add("customer:1", "nation:2")
    assert w.remove(0).tuples == (("customer:1", "nation:2"),) and w.edit(1, 0, "customer:2").tuples[1] == ("customer:2", "nation:2")
    with pytest.raises(ValueError):
        w.clear().search()
    r = udfs.register_search("found", w.remove(1), k=3, m=3, d=1)
    assert spark.table("found").count() == len(r.rows) == 3


def test_measures(spark):
    ranking = spark.createDataFrame([(1, "a", 3.0), (2, "b", 2.0), (3, "c", 1.0)], "rank long, x string, score double")
    truth = spark.createDataFrame([("a",), ("c",), ("z",)], "x string")
    one = lambda df: {r.k: round(r.value, 6) for r in df.collect()}
    assert one(measures.precision(ranking, truth, ["x"], [1, 3])) == {1: 1.0, 3: round(2 / 3, 6)}
    assert one(measures.recall(ranking, truth, ["x"], [3])) == {3: round(2 / 3, 6)}
    assert one(measures.average_precision(ranking, truth, ["x"], [3])) == {3: round((1 + 2 / 3) / 3, 6)}
    graded = spark.createDataFrame([("a", 2), ("c", 1)], "x string, gain int")
    from math import log2
    assert one(measures.ndcg(ranking, graded, ["x"], [3])) == {3: round((2 + 1 / 2) / (2 + 1 / log2(3)), 6)}
    scored = ranking.withColumn("grade", F.array_position(F.array(F.lit("c"), F.lit("b"), F.lit("a")), F.col("x")))
    assert measures.kendall_tau(scored, "score", "grade").first().tau == pytest.approx(1.0)
    assert measures.jaccard(truth, truth.limit(0)) == 0.0


def test_functions_for_sql(spark):
    udfs.register(spark)
    assert spark.sql("SELECT cosine(array(1.0D, 0.0D), array(1.0D, 1.0D))").first()[0] == pytest.approx(2**-0.5)
    assert spark.sql("SELECT cosine(array(0.0D), array(1.0D))").first()[0] is None
    assert sorted(r.mask for r in spark.sql("SELECT * FROM pattern_supers(1, 3)").collect()) == [1, 3, 5, 7]
    assert spark.sql("SELECT ndcg(r, g) FROM VALUES (1L, 2.0D), (2L, 1.0D) t(r, g)").first()[0] == pytest.approx(1.0)


def test_readers(spark, tmp_path):
    rows = [("a", "p", "b"), ("b", "q", "c")]
    df = spark.createDataFrame(rows, SCHEMA)
    df.write.parquet(f"{tmp_path}/x.parquet")
    df.write.csv(f"{tmp_path}/x.csv")
    df.write.json(f"{tmp_path}/x.json")
    df.write.option("sep", "\t").csv(f"{tmp_path}/x.tsv")
    (tmp_path / "x.nt").write_text("# note\n<a> <p> <b> .\n<b> <q> \"c\" .\nbroken line\n\n")
    for kind in ("parquet", "csv", "tsv", "json", "nt"):
        good, bad = readers.triples(spark, f"{tmp_path}/x.{kind}", kind)
        assert sorted(map(tuple, good.collect())) == rows, kind
        assert bad.count() == (kind == "nt")
    with pytest.raises(ValueError):
        readers.triples(spark, f"{tmp_path}/x.nt", "nt", "fail")
    spark.dataSource.register(readers.TripleDataSource)
    assert sorted(map(tuple, spark.read.format("triples").load(f"{tmp_path}/x.nt").collect())) == rows
    readers.write_ranking(df, f"{tmp_path}/out", "json")
    assert spark.read.json(f"{tmp_path}/out").count() == 2


def test_adjacency_buckets_are_pruned_and_agree(spark, sf, tmp_path):
    from tuplescout.sources.graph import with_adjacency

    g = graph_of(spark, sf)
    a = with_adjacency(g, str(tmp_path), 16)
    ids = [g.node_id("customer:0"), g.node_id("nation:2")]
    assert sorted(map(tuple, hops(a, ids, 2).collect())) == sorted(map(tuple, hops(g, ids, 2).collect()))
    assert a.adjacency(direction="in").count() == a.adjacency(direction="out").count() == g.triples().count()
    frontier = spark.createDataFrame([(ids[0],)], "node long")
    plan = a.adjacent(frontier, 1)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [node_bucket" in plan or "node_bucket#" in plan.split("PartitionFilters")[1][:80]


def test_plan_facts(spark, sf):
    g = graph_of(spark, sf)
    facts = measures.plan_facts(g.edges("placed_by").groupBy("obj").count())
    assert facts["exchanges"] == 1 and facts["python"] == facts["nested_loop"] == 0


def test_witness_shows_the_weights_of_its_own_edges(spark, sf):
    r = fixed("W-KEY", spark, sf, 3, keep_examples=True)
    at = 1 + [a for a, _, _ in r.rows].index(tuple(example(sf, "W-KEY"))) if tuple(example(sf, "W-KEY")) in [a for a, _, _ in r.rows] else None
    rows = witnesses(r, own=True).collect()
    assert all(x.own_weight > 0 for x in rows)
    assert all(x.own_weight == pytest.approx(x.weight) for x in rows if x.rank == at)


def test_suggestions_from_a_sorted_token_index(spark, sf, tmp_path):
    names = assist.entities(spark, sf, ("customer", "nation"))
    index = assist.write_token_index(names, f"{tmp_path}/tokens")
    for text in ("customer 00000001", "cust", "nation 2", "NATION", "none such", "", "0000 customer"):
        assert assist.suggest_indexed(index, text).collect() == assist.suggest(names, text).collect(), text
    plan = index.where((F.col("token") >= "na") & (F.col("token") < "nb"))._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(token,na)" in plan and "LessThan(token,nb)" in plan


def test_keywords_are_matched_with_names(spark):
    g = graph(spark, [("a", "likes", "red box"), ("a", "likes", "blue ball"), ("b", "likes", "Red ball"), ("c", "knows", "b")])
    tokens = g.names.select("node", F.explode(assist.tokens(F.col("name"))).alias("token"))
    found = {r.node: r.total_hops for r in baselines.keyword_search(g, tokens, ["RED", "ball"], 1).collect()}
    assert found == {"Red ball": 0, "b": 2, "a": 2}
    assert baselines.keyword_search(g, tokens, ["red", "nowhere"], 2).count() == baselines.keyword_search(g, tokens, [], 2).count() == 0


def test_ids_are_audited_and_in_range(spark):
    from tuplescout.functions import ids
    from tuplescout.sources.graph import CollidingNames, audited

    audited(spark.createDataFrame([(1, "a"), (2, "b"), (1, "a")], "node long, name string"))
    with pytest.raises(CollidingNames):
        audited(spark.createDataFrame([(1, "a"), (2, "b"), (1, "c")], "node long, name string"))
    keys = spark.createDataFrame([(0,), (ids.LOW,)], "k long")
    assert [r.n for r in keys.select(ids.name_of(ids.packed("item", F.col("k")), F.lit(None)).alias("n")).collect()] == ["item:0", f"item:{ids.LOW}"]
    for bad in (-1, ids.LOW + 1):
        with pytest.raises(Exception, match="keys must be from 0"):
            spark.range(1).select(ids.packed("order", F.lit(bad))).collect()


def test_fused_reads_fewer_edges(spark, sf):
    g = graph_of(spark, sf)
    ids = [g.node_id(n) for n in example(sf, "W-TRADE")]
    exact, fused = (around(g, ids, 2, fused=f)[1].select("subj", "prop", "obj") for f in (False, True))
    assert fused.count() < 0.9 * exact.count() and fused.exceptAll(exact).count() == 0


def test_edges_have_their_participation(spark, sf):
    g = graph_of(spark, sf)
    ids = [g.node_id(n) for n in example(sf, "W-B")]
    h, edges = around(g, ids, 2)
    assert "participation" in edges.columns
    assert sorted(map(tuple, weigh(g, edges, h, 2).collect())) == sorted(map(tuple, weigh(g, edges.drop("participation"), h, 2).collect()))


def test_edge_cases_of_every_entry_point(spark, sf):
    """Empty graph, unknown and repeated entities, arities, k, m and d out of bounds, absent labels, null ends."""
    from tuplescout.plans.explore import best_first
    from tuplescout.plans.intent import intent_graph
    from tuplescout.workloads.intents import UnknownEntity

    g = graph(spark, [("a", "p", "b"), ("b", "q", "c"), ("d", "p", "c"), (None, "p", "a"), ("a", "p", None)])
    assert g.triples().count() == 3
    with pytest.raises(UnknownEntity):
        discovered(graph(spark, [("x", "p", "y")]), ["a"])
    with pytest.raises(UnknownEntity):
        discovered(g, ["a", "nobody"])
    with pytest.raises(UnknownEntity):
        discovered(graph_of(spark, sf), ["customer:99999999"])
    with pytest.raises(ValueError, match="differ"):
        discovered(g, ["a", "a"])
    with pytest.raises(ValueError):
        discovered(g, [])
    with pytest.raises(ValueError):
        search(g, [["a"], ["a", "b"]])
    with pytest.raises(DisconnectedExample):
        discovered(graph(spark, [("a", "p", "b"), ("c", "p", "d")]), ["a", "c"])
    for m in (0, 63):
        with pytest.raises(ValueError):
            discovered(g, ["a", "b"], m=m)
    with pytest.raises(ValueError):
        discovered(g, ["a"], d=0)
    intent = discovered(g, ["a", "b"], m=1)
    assert len(intent.edges) == 1
    assert len(discovered(g, ["a", "b"], m=60).edges) <= 3
    with pytest.raises(ValueError):
        best_first(g, intent, 0)
    many = best_first(g, intent, 1000)
    assert [a for a, _, _ in many.rows] == [("d", "c")]
    with pytest.raises(ValueError):
        intent_graph([("a", "p", "b", 1.0)], ["a", "a"], 1)
    with pytest.raises(KeyError):
        g.edges("absent")


def test_stored_patterns_are_deleted(spark, sf):
    import glob

    from tuplescout.session import shared_folder
    from tuplescout.workloads.intents import fixed

    folder = shared_folder(spark).removeprefix("file:")
    before = set(glob.glob(f"{folder}/mask*"))
    r = fixed("W-KEY", spark, sf, 5)
    assert r.rows and set(glob.glob(f"{folder}/mask*")) == before
    costs = r.cost_table().collect()
    assert len(costs) == r.stats["evaluated"] and sum(c.rows_stored for c in costs) == r.stats["rows_stored"]
    assert all(c.build_rows > 0 and c.bytes_stored >= 8 * c.rows_stored for c in costs)


def test_measures_of_intents_and_runs(spark):
    from tuplescout.operators import measures

    edges = [("a", "p", "b", 1.0), ("b", "q", "c", 5.0), ("a", "r", "c", 0.5), ("c", "s", "d", 4.0), ("d", "t", "e", 3.0)]
    for m in (1, 2, 3, 4, 5):
        for strategy in ("grow", "sweep", "split"):
            assert 0 < measures.weight_ratio(edges, ["a", "b"], m, strategy) <= 1
    facts = measures.run_facts(spark, lambda: spark.range(1000).repartition(3).groupBy((F.col("id") % 7).alias("k")).count().collect())
    assert facts["jobs"] >= 1 and facts["tasks"] >= 3 and facts["shuffle_bytes"] > 0 and facts["spilled_bytes"] == 0
    p = spark.createDataFrame([(1, 2.0, 1), (2, 4.0, 2), (3, 7.0, 3)], "rank long, score double, grade int")
    assert abs(measures.pearson(p, "score", "grade").first()[0] - 0.9933992677987828) < 1e-12


def test_containing_equals_nested_loops(spark):
    from tuplescout.operators import relational as R

    texts = spark.createDataFrame([(1, "xa b c d e fy"), (2, "a b c d e f"), (3, "a b  c d e"), (4, None), (5, ""), (6, "one"), (7, "b\nq c d e f g")], "i int, t string")
    items = spark.createDataFrame([(1, "a b c d e f"), (2, "b c"), (3, "a b  c d e"), (4, "one"), (5, "b\nq c d e f"), (6, ""), (7, None)], "j int, q string")
    want = sorted(map(tuple, R.theta(texts, items, F.contains("t", F.col("q"))).select("i", "j").collect()))
    assert sorted(map(tuple, R.containing(texts, "t", items, "q", 7).select("i", "j").collect())) == want and (1, 1) in want
