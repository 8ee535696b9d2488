import shutil

from pyspark.sql import functions as F

from tuplescout.sources.graph import graph_of
from tuplescout.streaming import edges as E
from tuplescout.workloads.keys_relational import QUERIES


def arrive(spark, sf, folder, parts=3):
    """The events in order of time, in some files."""
    ev = spark.read.parquet(f"{sf}/events.parquet")
    for k in range(parts):
        ev.where(F.col("event_id") % parts == k).coalesce(1).write.mode("append").parquet(folder)
    return ev


def run(df, tmp, name, mode="append"):
    E.to_table(df, f"{tmp}/{name}", f"{tmp}/cp-{name}", mode).awaitTermination()
    return df.sparkSession.read.parquet(f"{tmp}/{name}")


def to_memory(df, name, mode):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_stream_edges_and_statistics_equal_the_batch(spark, sf, tmp_path):
    arrive(spark, sf, f"{tmp_path}/in")
    g = graph_of(spark, sf)
    want = g.triples([p for p in g.props if p.startswith("did_")])
    stream = E.distinct_triples(E.triples(E.event_stream(spark, f"{tmp_path}/in")))
    got = run(stream.drop("ts"), tmp_path, "triples").select("subj", "prop", "obj")
    assert rows(got) == rows(want.select("subj", "prop", "obj"))
    counts = to_memory(E.prop_counts(E.distinct_triples(E.triples(E.event_stream(spark, f"{tmp_path}/in")))), "counts", "complete")
    assert rows(counts) == rows(want.groupBy("prop").count())
    parts = to_memory(E.participation(E.distinct_triples(E.triples(E.event_stream(spark, f"{tmp_path}/in")))), "parts", "complete")
    assert rows(parts.where("out").select("prop", "node", "n")) == rows(want.groupBy("prop", "subj").count())


def test_windows_equal_the_batch(spark, sf, tmp_path):
    arrive(spark, sf, f"{tmp_path}/in")
    for key, options in (("win_tumbling", {"size": "1 day"}), ("win_sliding", {"size": "1 day", "slide": "6 hours"}), ("win_session", {"gap": "6 hours", "by": ["user_id"]})):
        s = E.windowed(E.event_stream(spark, f"{tmp_path}/in"), late="60 days", **options)
        got = to_memory(s, key, "complete")
        batch = QUERIES[key](spark, sf)
        assert rows(got.select(*batch.columns)) == rows(batch), key


def test_restart_goes_on_where_it_ended(spark, sf, tmp_path):
    ev = arrive(spark, sf, f"{tmp_path}/all", 4)
    files = sorted((tmp_path / "all").glob("*.parquet"))
    (tmp_path / "in").mkdir()
    stream = lambda: E.distinct_triples(E.triples(E.event_stream(spark, f"{tmp_path}/in"))).drop("ts")
    for half in (files[:2], files[2:]):
        for f in half:
            shutil.copy(f, tmp_path / "in")
        got = run(stream(), tmp_path, "out")
    assert got.count() == got.distinct().count() == E.triples(ev.select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"), F.col("ts").cast("timestamp").alias("ts"))).select("subj", "prop", "obj").distinct().count()


def test_dedupe_late_and_funnel(spark, sf, tmp_path):
    ev = arrive(spark, sf, f"{tmp_path}/in")
    arrive(spark, sf, f"{tmp_path}/in")  # everything twice
    got = run(E.dedupe(E.event_stream(spark, f"{tmp_path}/in", 100), ["event_id"], "40 days"), tmp_path, "once")
    assert got.count() == ev.count()
    q = E.late_side(E.event_stream(spark, f"{tmp_path}/in"), f"{tmp_path}/side", f"{tmp_path}/cp-side", 3600).trigger(availableNow=True).start()
    q.awaitTermination()
    on, late = (spark.read.parquet(f"{tmp_path}/side/{k}").count() for k in ("on", "late"))
    assert on + late == 2 * ev.count() and late > 0
    (tmp_path / "one").mkdir()
    shutil.rmtree(tmp_path / "one")
    arrive(spark, sf, f"{tmp_path}/one")
    v, p = (E.event_stream(spark, f"{tmp_path}/one", 100).where(f"event_type = '{k}'") for k in ("view", "purchase"))
    assert rows(run(E.funnel(v, p, late="40 days"), tmp_path, "funnel")) == rows(QUERIES["stream_funnel"](spark, sf))


def test_standing_pattern(spark, sf, tmp_path):
    arrive(spark, sf, f"{tmp_path}/in")
    g = graph_of(spark, sf)
    pattern = (("c", "did_purchase", "k"), [("c", "customer_nation", "n"), ("s", "supplier_nation", "n")])
    got = run(E.standing(E.triples(E.event_stream(spark, f"{tmp_path}/in")), g, pattern, ["c", "s", "k"]), tmp_path, "standing").distinct()
    c = g.edges("did_purchase").toDF("c", "k").join(g.edges("customer_nation").toDF("c", "n"), "c").join(g.edges("supplier_nation").toDF("s", "n"), "n")
    assert rows(got) == rows(c.select("c", "s", "k"))
