"""Driver queries of the relational operators on the given tables, each with SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tuplescout.operators import assist
from tuplescout.operators import relational as R
from tuplescout.operators.surroundings import around, weigh
from tuplescout.session import shared_path
from tuplescout.sources.catalogue import CATALOGUE
from tuplescout.sources.graph import graph_of
from tuplescout.workloads import oracles as O
from tuplescout.workloads.keys_graph import W_B, named_edges, rounded

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str):
    def keep(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f
    return keep


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# sources and sinks -------------------------------------------------------------------------------------------------

@query("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS sum_qty FROM lineitem GROUP BY l_returnflag")
def scan_lineitem(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("sum_qty"))


def _roundtrip(kind: str):
    def run(spark, sf_dir):
        rows, path = t(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey"), shared_path(spark, f"nation-{kind}")
        getattr(rows.write, kind)(path)
        return getattr(spark.read.schema("n_nationkey int, n_name string, n_regionkey int"), kind)(path).groupBy("n_regionkey").agg(F.count(F.lit(1)).alias("n"), F.sum("n_nationkey").cast("long").alias("sum_key"))
    return run


for _k in ("csv", "json"):
    QUERIES[f"{_k}_roundtrip"] = _roundtrip(_k)
    SQL[f"{_k}_roundtrip"] = "SELECT n_regionkey, count(*) AS n, CAST(sum(n_nationkey) AS BIGINT) AS sum_key FROM nation GROUP BY n_regionkey"


# filters -----------------------------------------------------------------------------------------------------------

@query("SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1999-01-01' AND o_orderstatus IN ('F', 'P') AND o_totalprice BETWEEN 100000 AND 200000 AND o_orderpriority LIKE '1%'")
def filter_orders(spark, sf_dir):
    day = lambda s: F.lit(s).cast("timestamp_ntz")
    return t(spark, sf_dir, "orders").where((F.col("o_orderdate") >= day("1998-01-01")) & (F.col("o_orderdate") < day("1999-01-01")) & F.col("o_orderstatus").isin("F", "P")
                                            & F.col("o_totalprice").between(100000, 200000) & F.col("o_orderpriority").like("1%")).select("o_orderkey", "o_custkey")


@query("SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS band, count(*) AS n FROM part GROUP BY 1")
def case_bands(spark, sf_dir):
    band = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "medium").otherwise("large")
    return t(spark, sf_dir, "part").groupBy(band.alias("band")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT d.doc_id, l.quality IS NOT DISTINCT FROM l.toxic AS same FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id")
def null_safe_match(spark, sf_dir):
    return t(spark, sf_dir, "documents").select("doc_id").join(t(spark, sf_dir, "labels"), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(F.col("toxic")).alias("same"))


# joins -------------------------------------------------------------------------------------------------------------

_ORDER_NATION = "SELECT s.s_nationkey, count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem) l JOIN supplier s ON s.s_suppkey = l.l_suppkey GROUP BY s.s_nationkey"


def _order_nation(strategy: str):
    def run(spark, sf_dir):
        g = graph_of(spark, sf_dir)
        a = g.edges("order_supplier").select(F.col("subj").alias("o"), F.col("obj").alias("s"))
        b = g.edges("supplier_nation").select(F.col("subj").alias("s"), F.col("obj").alias("n"))
        per = R.equi(a, b, ["s"], strategy=strategy).groupBy("n").agg(F.count(F.lit(1)).alias("k"))
        return g.named(per, "n").select(F.substring_index("n", ":", -1).cast("int").alias("s_nationkey"), F.col("k").alias("n"))
    return run


for _k, _s in (("broadcast", "broadcast"), ("shuffle_hash", "hash"), ("sort_merge", "merge")):
    QUERIES[f"join_{_k}"], SQL[f"join_{_k}"] = _order_nation(_s), _ORDER_NATION


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def join_semi_labeled(spark, sf_dir):
    return R.having(t(spark, sf_dir, "documents").select("doc_id"), t(spark, sf_dir, "labels"), ["doc_id"])


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti_unlabeled(spark, sf_dir):
    return R.lacking(t(spark, sf_dir, "documents").select("doc_id"), t(spark, sf_dir, "labels"), ["doc_id"])


@query("SELECT n.n_nationkey AS k, s.n AS n FROM nation n FULL JOIN (SELECT s_nationkey, count(*) AS n FROM supplier WHERE s_acctbal > 5000 GROUP BY s_nationkey) s ON s.s_nationkey = n.n_nationkey")
def join_full_outer(spark, sf_dir):
    s = t(spark, sf_dir, "supplier").where("s_acctbal > 5000").groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    return R.equi(t(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k")), s, ["k"], "full")


@query("SELECT d.doc_id, b.item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def join_theta_quotes(spark, sf_dir):
    items = t(spark, sf_dir, "benchmark").select("item_id", F.col("text").alias("quote"))
    return R.containing(t(spark, sf_dir, "documents").select("doc_id", "text"), "text", items, "quote", items.count()).select("doc_id", "item_id")


@query("SELECT c.c_custkey, o.o_orderkey FROM customer c LEFT JOIN (SELECT * FROM orders WHERE o_orderpriority = '1-URGENT') o ON o.o_custkey = c.c_custkey")
def join_left_outer(spark, sf_dir):
    urgent = t(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey")
    return R.equi(t(spark, sf_dir, "customer").select("c_custkey"), urgent, ["c_custkey"], "left")


@query("SELECT n.n_nationkey, s.s_suppkey FROM supplier s RIGHT JOIN nation n ON n.n_nationkey = s.s_nationkey")
def join_right_outer(spark, sf_dir):
    s = t(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("n_nationkey"), "s_suppkey")
    return R.equi(s, t(spark, sf_dir, "nation").select("n_nationkey"), ["n_nationkey"], "right").select("n_nationkey", "s_suppkey")


@query("SELECT r_name, c_mktsegment FROM region CROSS JOIN (SELECT DISTINCT c_mktsegment FROM customer)")
def join_cross(spark, sf_dir):
    segments = t(spark, sf_dir, "customer").select("c_mktsegment").distinct()
    return t(spark, sf_dir, "region").select("r_name").crossJoin(F.broadcast(segments))  # a categorical column by five regions


@query("SELECT n.n_nationkey, x.c_custkey, x.rank FROM nation n, LATERAL (SELECT c_custkey, row_number() OVER (ORDER BY c_acctbal DESC, c_custkey) AS rank FROM customer c WHERE c.c_nationkey = n.n_nationkey QUALIFY rank <= 2) x")
def join_lateral(spark, sf_dir):
    nation, customer = t(spark, sf_dir, "nation").alias("n"), t(spark, sf_dir, "customer")
    best = customer.where(F.col("c_nationkey") == F.col("n.n_nationkey").outer()).select("c_custkey", F.row_number().over(Window.orderBy(F.desc("c_acctbal"), "c_custkey")).alias("rank"))
    return nation.lateralJoin(best.where("rank <= 2")).select("n_nationkey", "c_custkey", F.col("rank").cast("long").alias("rank"))


@query("""SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median_qty, list_sort(list(DISTINCT l_linestatus))::VARCHAR AS statuses, bool_or(l_discount > 0.09) AS any_large, bool_and(l_quantity > 0) AS all_positive,
  true AS approx_within FROM lineitem GROUP BY l_returnflag""")
def agg_sets_and_quantiles(spark, sf_dir):
    near = F.abs(F.approx_count_distinct("l_partkey", 0.02) - F.count_distinct("l_partkey")) <= 0.1 * F.count_distinct("l_partkey")
    a = t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(
        F.percentile("l_quantity", 0.5).alias("median_qty"), F.sort_array(F.collect_set("l_linestatus")).alias("s"), F.bool_or(F.col("l_discount") > 0.09).alias("any_large"),
        F.bool_and(F.col("l_quantity") > 0).alias("all_positive"), near.alias("approx_within"))
    return a.select("l_returnflag", "median_qty", F.concat(F.lit("["), F.array_join("s", ", "), F.lit("]")).alias("statuses"), "any_large", "all_positive", "approx_within")


@query("SELECT p_partkey, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS dense, round(percent_rank() OVER (PARTITION BY p_brand ORDER BY p_size), 6) AS share FROM part")
def rank_parts(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return t(spark, sf_dir, "part").select("p_partkey", F.dense_rank().over(w).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 6).alias("share"))


@query("""SELECT p_partkey, levenshtein(p_name, 'small ring') AS distance, array_to_string(list_transform(string_split(p_name, ' '), lambda w: upper(w[1]) || lower(w[2:])), ' ') AS title FROM part""")
def name_distance(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.levenshtein("p_name", F.lit("small ring")).cast("long").alias("distance"), F.initcap("p_name").alias("title"))


@query("""SELECT p.event_id, v.event_id AS view_id FROM events p JOIN events v ON v.user_id = p.user_id AND v.event_type = 'view' AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 24 HOUR WHERE p.event_type = 'purchase'""")
def join_interval(spark, sf_dir):
    e = t(spark, sf_dir, "events")
    p = e.where("event_type = 'purchase'").select("user_id", "event_id", "ts")
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("view_ts"))
    return R.within(p, v, "user_id", "ts", "view_ts", 24 * 3600).select("event_id", "view_id")


@query("""SELECT p.event_id, (SELECT max_by(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts < p.ts) AS prev_event_id FROM events p WHERE p.event_type = 'purchase'""")
def join_asof(spark, sf_dir):
    e = t(spark, sf_dir, "events").select("user_id", "event_id", "ts", "event_type")
    return R.asof(e.where("event_type = 'purchase'"), e.where("event_type = 'view'"), "user_id", "ts", "event_id", "event_id").select("event_id", "prev_event_id")


# aggregates --------------------------------------------------------------------------------------------------------

_PROPS = "(SELECT split_part(subj, ':', 1) AS kind, prop FROM triples)"


def _kinds(spark, sf_dir) -> DataFrame:
    g = graph_of(spark, sf_dir)
    kind = spark.createDataFrame([(p.name, p.subj_kind) for p in CATALOGUE], "prop string, kind string")
    return g.triples().select("prop").join(F.broadcast(kind), "prop")


for _kind in ("rollup", "cube"):
    QUERIES[f"prop_{_kind}"] = lambda spark, sf_dir, k=_kind: R.multi_agg(_kinds(spark, sf_dir), ["kind", "prop"], k, F.count(F.lit(1)).alias("n")).withColumn("gid", F.col("gid").cast("long"))
    SQL[f"prop_{_kind}"] = O.with_triples(f"SELECT kind, prop, CAST(grouping_id(kind, prop) AS BIGINT) AS gid, count(*) AS n FROM {_PROPS} GROUP BY {_kind}(kind, prop)")


@query(O.with_triples(f"SELECT kind, prop, count(*) AS n FROM {_PROPS} GROUP BY GROUPING SETS ((kind), (prop))"))
def prop_grouping_sets(spark, sf_dir):
    return _kinds(spark, sf_dir).groupingSets([["kind"], ["prop"]], "kind", "prop").agg(F.count(F.lit(1)).alias("n"))


@query(O.with_triples("SELECT degree, count(*) AS n_nodes FROM (SELECT node, count(*) AS degree FROM (SELECT subj AS node FROM triples UNION ALL SELECT obj FROM triples) GROUP BY node) GROUP BY degree"))
def degree_distribution(spark, sf_dir):
    return graph_of(spark, sf_dir).degrees().groupBy((F.col("n_in") + F.col("n_out")).alias("degree")).agg(F.count(F.lit(1)).alias("n_nodes"))


_TYPES = ["click", "error", "purchase", "signup", "view"]


@query("SELECT user_id, " + ", ".join(f"nullif(count(*) FILTER (event_type = '{e}'), 0) AS {e}" for e in _TYPES) + " FROM events GROUP BY user_id")
def pivot_events(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", _TYPES).count()


# windows -----------------------------------------------------------------------------------------------------------

@query(O.with_triples("SELECT node, subj, prop, obj, rank FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY round(weight, 9) DESC, subj, prop, obj) AS rank FROM (SELECT unnest([subj, obj]) AS node, * FROM (" + O.weights("kept") + "))) WHERE rank <= 3",
                      *O.hops(W_B, 1), O.surroundings(1), *O.flagged(W_B, 1), *O.STATS, "kept AS (SELECT * FROM flagged)"))
def rank_edges_per_node(spark, sf_dir):
    g = graph_of(spark, sf_dir)
    h, edges = around(g, [g.node_id(n) for n in W_B], 1)
    e = named_edges(g, weigh(g, edges, h, 2), "weight")
    e = e.withColumn("node", F.explode(F.array("subj", "obj")))
    return R.topk_per_group(e, ["node"], [F.desc(F.round("weight", 9)), "subj", "prop", "obj"], 3).select("node", "subj", "prop", "obj", F.col("rank").cast("long"))


@query("SELECT o_orderkey, count(*) OVER w AS n_before, round(sum(o_totalprice) OVER w, 2) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)")
def running_orders(spark, sf_dir):
    o = t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    o = R.running(o, ["o_custkey"], ["o_orderdate", "o_orderkey"], "n_before", F.count(F.lit(1)))
    return rounded2(R.running(o, ["o_custkey"], ["o_orderdate", "o_orderkey"], "running", F.sum("o_totalprice")).select("o_orderkey", "n_before", "running"), "running")


def rounded2(df: DataFrame, c: str) -> DataFrame:
    return df.withColumn(c, F.round(c, 2))


@query("SELECT event_id, CAST(epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS gap FROM events")
def lag_events(spark, sf_dir):
    e = t(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "ts")
    return e.select("event_id", (F.col("us") - F.lag("us").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).alias("gap"))


@query("SELECT p_partkey, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS INTEGER) AS quartile FROM part")
def ntile_parts(spark, sf_dir):
    return R.ranked(t(spark, sf_dir, "part"), ["p_brand"], ["p_retailprice", "p_partkey"], "quartile", F.ntile(4)).select("p_partkey", "quartile")


# top-k and sets ----------------------------------------------------------------------------------------------------

@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10")
def topk_parts(spark, sf_dir):
    return R.topk(t(spark, sf_dir, "part").select("p_partkey", "p_retailprice"), [F.desc("p_retailprice"), "p_partkey"], 10)


@query("SELECT c_mktsegment, c_custkey, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS rank FROM customer) WHERE rank <= 3")
def topk_per_segment(spark, sf_dir):
    return R.topk_per_group(t(spark, sf_dir, "customer"), ["c_mktsegment"], [F.desc("c_acctbal"), "c_custkey"], 3).select("c_mktsegment", "c_custkey", "rank")


@query("SELECT p_partkey, p_size FROM (SELECT *, rank() OVER (ORDER BY p_size DESC) AS r FROM part) WHERE r <= 10")
def topk_with_ties(spark, sf_dir):
    return R.topk_with_ties(t(spark, sf_dir, "part").select("p_partkey", "p_size"), "p_size", 10)


@query(O.with_triples("SELECT subj AS node FROM triples UNION SELECT obj FROM triples"))
def set_union_nodes(spark, sf_dir):
    g = graph_of(spark, sf_dir)
    x = g.triples()
    return g.named(R.union([x.select(F.col("subj").alias("node")), x.select(F.col("obj").alias("node"))]), "node")


@query(O.with_triples("SELECT subj, obj FROM triples WHERE prop = 'did_view' INTERSECT SELECT subj, obj FROM triples WHERE prop = 'did_purchase'"))
def set_intersect_pairs(spark, sf_dir):
    g = graph_of(spark, sf_dir)
    return g.named(g.edges("did_view").intersect(g.edges("did_purchase")), "subj", "obj")


@query(O.with_triples("SELECT subj, obj FROM triples WHERE prop = 'did_view' EXCEPT SELECT subj, obj FROM triples WHERE prop = 'did_purchase'"))
def set_except_pairs(spark, sf_dir):
    g = graph_of(spark, sf_dir)
    return g.named(g.edges("did_view").subtract(g.edges("did_purchase")), "subj", "obj")


# strings, dates, arrays, maps, JSON --------------------------------------------------------------------------------

@query("SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def url_hosts(spark, sf_dir):
    return t(spark, sf_dir, "pages").groupBy(F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT DISTINCT unnest(regexp_extract_all(lower(p_name), '[a-z0-9]+')) AS token, 'part:' || p_partkey AS node FROM part")
def token_index(spark, sf_dir):
    return assist.token_index(assist.entities(spark, sf_dir, ("part",))).select("token", "node")


@query("SELECT c_custkey, regexp_replace(lower(c_name), '[^a-z0-9]+', ' ', 'g') AS name FROM customer")
def name_normalize(spark, sf_dir):
    return t(spark, sf_dir, "customer").select("c_custkey", F.regexp_replace(F.lower("c_name"), "[^a-z0-9]+", " ").alias("name"))


@query("SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS n FROM orders GROUP BY 1")
def orders_by_month(spark, sf_dir):
    return t(spark, sf_dir, "orders").groupBy(F.date_trunc("month", F.col("o_orderdate")).cast("timestamp_ntz").alias("month")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(datediff('day', o.o_orderdate, l.l_shipdate) AS INTEGER) AS days, count(*) AS n FROM lineitem l JOIN orders o ON o.o_orderkey = l.l_orderkey GROUP BY 1")
def ship_delay(spark, sf_dir):
    o = t(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    line = t(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_shipdate")
    return line.join(o, "o_orderkey").groupBy(F.datediff("l_shipdate", "o_orderdate").alias("days")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT doc_id, CAST(i - 1 AS INTEGER) AS pos, w[i] AS token FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS i FROM (SELECT doc_id, string_split(text, ' ') AS w FROM documents))")
def explode_tokens(spark, sf_dir):
    return t(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", " ")).alias("pos", "token"))


@query("SELECT p_partkey, p_brand AS brand, CAST(p_size AS VARCHAR) AS size, 3 AS n FROM part")
def map_card(spark, sf_dir):
    m = F.map_from_arrays(F.array(F.lit("brand"), F.lit("size"), F.lit("type")), F.array(F.col("p_brand"), F.col("p_size").cast("string"), F.col("p_type")))
    p = t(spark, sf_dir, "part").withColumn("m", m)
    return p.select("p_partkey", F.col("m")["brand"].alias("brand"), F.col("m")["size"].alias("size"), F.size(F.map_filter("m", lambda k, v: v.isNotNull())).alias("n"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def json_props(spark, sf_dir):
    k = F.variant_get(F.parse_json("props"), "$.k", "long")
    return t(spark, sf_dir, "events").groupBy(k.alias("k")).agg(F.count(F.lit(1)).alias("n"))


# event windows, the batch twins of the streams ---------------------------------------------------------------------

def _events(spark, sf_dir) -> DataFrame:
    return t(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"), F.col("ts").cast("timestamp").alias("ts"))


@query("SELECT epoch_us(date_trunc('day', ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL")
def win_tumbling(spark, sf_dir):
    return _events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("window.start").alias("start_us"), "event_type", "n")


@query("""SELECT s AS start_us, event_type, count(*) AS n FROM (SELECT event_type, unnest([(epoch_us(ts) // 21600000000 - j) * 21600000000 FOR j IN range(0, 4)]) AS s FROM events) GROUP BY ALL""")
def win_sliding(spark, sf_dir):
    return _events(spark, sf_dir).groupBy(F.window("ts", "1 day", "6 hours"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("window.start").alias("start_us"), "event_type", "n")


@query("""SELECT user_id, min(us) AS start_us, count(*) AS n FROM (SELECT user_id, us, sum(fresh) OVER (PARTITION BY user_id ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (
  SELECT user_id, event_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 21600000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g""")
def win_session(spark, sf_dir):
    return _events(spark, sf_dir).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


@query("""SELECT v.user_id, CAST(json_extract_string(v.props, '$.k') AS BIGINT) AS k, v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON p.user_id = v.user_id
  AND json_extract_string(p.props, '$.k') = json_extract_string(v.props, '$.k') AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 DAY WHERE v.event_type = 'view' AND p.event_type = 'purchase'""")
def stream_funnel(spark, sf_dir):
    from tuplescout.streaming.edges import funnel

    e = _events(spark, sf_dir)
    return funnel(e.where("event_type = 'view'"), e.where("event_type = 'purchase'"))
