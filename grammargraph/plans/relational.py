"""Relational queries around the graphs, in plain Spark calls, and streaming queries that run to the end of their input."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grammargraph.operators import compress as gc
from grammargraph.operators import lists, pieces
from grammargraph.operators.components import materialise
from grammargraph.plans.catalog import _COUNTS_G2_GAPS, _CUT, _LINKS, CODECS, _gapped, adjacency, graph, query
from grammargraph.sources import graphs
from grammargraph.sources.tables import links, table
from grammargraph.streaming import edges as streams


def _customers(s: SparkSession, d: str) -> DataFrame:
    who = table(s, d, "customer", "c_custkey", "c_mktsegment", "c_nationkey")
    return graph(s, d, "g1").join(who, F.col("src") == F.col("c_custkey"))


@query("rollup_degree", "select coalesce(c_mktsegment, 'all') as segment, coalesce(cast(c_nationkey as varchar), 'all') as nation, count(*) as edges from {g1} join customer on src = c_custkey group by rollup (c_mktsegment, c_nationkey)")
def rollup_degree(s: SparkSession, d: str) -> DataFrame:
    return _customers(s, d).rollup(F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").cast("string").alias("nation")).agg(F.count("*").alias("edges")).na.fill("all", ["segment", "nation"])


@query("cube_events", "select coalesce(event_type, 'all') as event_type, coalesce(strftime(day, '%Y-%m-%d'), 'all') as day, count(*) as events from (select event_type, cast(ts as date) as day from events) group by cube (event_type, day)")
def cube_events(s: SparkSession, d: str) -> DataFrame:
    dated = table(s, d, "events", "event_type", "ts").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))
    return dated.cube("event_type", "day").agg(F.count("*").alias("events")).na.fill("all", ["event_type", "day"])


@query("grouping_sets_pages", f"select host, scheme, count(*) as links from (select lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#:]*)', 1)) as host, regexp_extract(url, '^([a-zA-Z]+):', 1) as scheme from ({_LINKS})) group by grouping sets ((host), (scheme), ())")
def grouping_sets_pages(s: SparkSession, d: str) -> DataFrame:
    parts = links(table(s, d, "pages", "url", "html")).selectExpr("lower(parse_url(url, 'HOST')) as host", "parse_url(url, 'PROTOCOL') as scheme")
    return s.sql("select host, scheme, count(*) as links from {p} group by grouping sets ((host), (scheme), ())", p=parts)


_INDEG = "(select dst as node, count(*) as indegree from {g1} group by dst)"


@query("rank_hubs", f"select * from (select node, indegree, cast(rank() over (order by indegree desc) as int) as rank, cast(dense_rank() over (order by indegree desc) as int) as dense from (select * from {_INDEG} order by indegree desc, node limit 10))")
def rank_hubs(s: SparkSession, d: str) -> DataFrame:
    """The ten most pointed-to parts; the ranks run over those ten rows only."""
    top = graph(s, d, "g1").groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indegree")).orderBy(F.desc("indegree"), "node").limit(10)
    by = Window.orderBy(F.desc("indegree"))
    return top.select("node", "indegree", F.rank().over(by).alias("rank"), F.dense_rank().over(by).alias("dense"))


_NTILE = "(select node, size, ntile(9) over (order by node) as part from (select src as node, count(*) as size from {g1} group by src))"


@query("ntile_nodes", f"select cast(part as int) as part, min(node) as first_node, max(node) as last_node, cast(sum(size) as bigint) as edges from {_NTILE} group by part")
def ntile_nodes(s: SparkSession, d: str) -> DataFrame:
    return _ninths(s, d).groupBy("part").agg(F.min("node").alias("first_node"), F.max("node").alias("last_node"), F.sum("size").alias("edges"))


def _ninths(s: SparkSession, d: str) -> DataFrame:
    """Nine equal runs of nodes by place, from a distributed count instead of a global window."""
    sized = adjacency(s, d, "g1").select("node", F.size("syms").cast("long").alias("size"))
    placed = pieces.running(sized.withColumn("one", F.lit(1).cast("long")), "node", "one")
    n = placed.count()
    big, small = n % 9, n // 9
    cut = big * (small + 1)
    part = F.when(F.col("before") < cut, F.floor(F.col("before") / (small + 1))).otherwise(big + F.floor((F.col("before") - cut) / max(small, 1)))
    return placed.select("node", "size", (part + 1).cast("int").alias("part"))


@query("window_running_edges", f"select node, cast(part as int) as part, cast(sum(size) over (partition by part order by node) as bigint) as running from {_NTILE}")
def window_running_edges(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy("part").orderBy("node").rowsBetween(Window.unboundedPreceding, 0)
    return _ninths(s, d).select("node", "part", F.sum("size").over(by).alias("running"))


def _year(s: SparkSession, d: str, year: int) -> DataFrame:
    when = table(s, d, "orders", "o_orderkey", "o_orderdate").where(F.year("o_orderdate") == year)
    return graph(s, d, "g4").join(when, F.col("src") == F.col("o_orderkey"), "left_semi").select(F.col("dst").alias("part"))


_YEAR = "(select dst as part from {g4} semi join (select o_orderkey as src from orders where year(o_orderdate) = %d) o using (src))"


@query("set_ops_union", f"select part from {_YEAR % 1997} union select part from {_YEAR % 1998}")
def set_ops_union(s: SparkSession, d: str) -> DataFrame:
    return _year(s, d, 1997).union(_year(s, d, 1998)).distinct()


@query("set_ops_intersect", f"select part from {_YEAR % 1997} intersect select part from {_YEAR % 1998}")
def set_ops_intersect(s: SparkSession, d: str) -> DataFrame:
    return _year(s, d, 1997).intersect(_year(s, d, 1998))


@query("set_ops_except", f"select part from {_YEAR % 1997} except all select part from {_YEAR % 1998}")
def set_ops_except(s: SparkSession, d: str) -> DataFrame:
    return _year(s, d, 1997).exceptAll(_year(s, d, 1998))


@query("anti_no_outlinks", "select o_orderkey as node from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)")
def anti_no_outlinks(s: SparkSession, d: str) -> DataFrame:
    items = table(s, d, "lineitem", "l_orderkey")
    return table(s, d, "orders", "o_orderkey").join(items, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").withColumnRenamed("o_orderkey", "node")


@query("semi_selected", "select c_custkey as node from customer where exists (select 1 from {g1} join part on dst = p_partkey where src = c_custkey and p_size = 1)")
def semi_selected(s: SparkSession, d: str) -> DataFrame:
    small = table(s, d, "part", "p_partkey", "p_size").where("p_size = 1")
    hit = graph(s, d, "g1").join(small, F.col("dst") == F.col("p_partkey"), "left_semi")
    return table(s, d, "customer", "c_custkey").withColumnRenamed("c_custkey", "node").join(hit, F.col("node") == F.col("src"), "left_semi")


@query("asof_event_order", "select event_id, prev_id from (select event_id, event_type, lag(event_id) over (partition by user_id order by ts, event_id) as prev_id from events) where event_type = 'purchase' and prev_id is not null")
def asof_event_order(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    events = table(s, d, "events", "event_id", "user_id", "ts", "event_type").withColumn("prev_id", F.last("event_id", True).over(by))
    return events.where("event_type = 'purchase' and prev_id is not null").select("event_id", "prev_id")


@query("moving_frame_trails", "select user_id, event_id, count(*) over (partition by user_id order by ts, event_id rows between 7 preceding and 1 preceding) as before from events")
def moving_frame_trails(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-7, -1)
    return table(s, d, "events", "user_id", "event_id", "ts").select("user_id", "event_id", F.count("*").over(by).alias("before"))


@query("range_frame_trails", "select user_id, event_id, count(*) over (partition by user_id order by epoch(ts) range between 3600 preceding and current row) as last_hour from events")
def range_frame_trails(s: SparkSession, d: str) -> DataFrame:
    by = Window.partitionBy("user_id").orderBy("seconds").rangeBetween(-3600, 0)
    timed = table(s, d, "events", "user_id", "event_id", "ts").withColumn("seconds", F.col("ts").cast("timestamp").cast("double"))
    return timed.select("user_id", "event_id", F.count("*").over(by).alias("last_hour"))


@query("range_join_piece", _CUT + " select c_custkey as node, piece from customer join c on c_custkey between first_node and last_node")
def range_join_piece(s: SparkSession, d: str) -> DataFrame:
    cut = F.broadcast(pieces.cut(adjacency(s, d, "g1"), 8000, "greedy"))  # a row a piece
    return table(s, d, "customer", "c_custkey").withColumnRenamed("c_custkey", "node").join(cut, F.col("node").between(F.col("first_node"), F.col("last_node"))).select("node", "piece")


@query("theta_conflicts", f"with t as (select a, b from {_COUNTS_G2_GAPS} where cnt >= 2 order by cnt desc, a, b limit 50) select p.a, p.b, q.b as c from t p, t q where p.b = q.a and p.a < q.b")
def theta_conflicts(s: SparkSession, d: str) -> DataFrame:
    top = materialise(gc.top_k(gc.count_pairs(_gapped(s, d, "g2")), 50))
    return top.select("a", "b").crossJoin(F.broadcast(top.selectExpr("a as qa", "b as c"))).where("b = qa and a < c").select("a", "b", "c")


@query("full_outer_compare", "select count(*) as unmatched from {g2} a full join (select dst as src, src as dst from {g3}) b using (src, dst) where a.src is null or b.src is null")
def full_outer_compare(s: SparkSession, d: str) -> DataFrame:
    left = graph(s, d, "g2").withColumn("l", F.lit(1))
    right = graphs.transpose(graph(s, d, "g3")).withColumn("r", F.lit(1))
    return left.join(right, ["src", "dst"], "full").where("l is null or r is null").agg(F.count("*").alias("unmatched"))


@query("json_props", "select event_type, round(avg(cast(json_extract_string(props, '$.k') as double)), 6) as mean_k from events group by event_type")
def json_props(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events", "event_type", "props").groupBy("event_type").agg(F.round(F.avg(F.get_json_object("props", "$.k").cast("double")), 6).alias("mean_k"))


@query("date_slices", "select strftime(o_orderdate, '%Y-%m') as month, count(*) as edges from (select distinct o_orderdate, o_custkey, l_partkey from orders join lineitem on o_orderkey = l_orderkey) group by 1")
def date_slices(s: SparkSession, d: str) -> DataFrame:
    items = table(s, d, "lineitem", "l_orderkey", "l_partkey")
    dated = table(s, d, "orders", "o_orderkey", "o_custkey", "o_orderdate").join(items, F.col("o_orderkey") == F.col("l_orderkey"))
    return dated.select("o_orderdate", "o_custkey", "l_partkey").distinct().groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("edges"))


@query("pivot_degree", "select user_id, cast(coalesce(sum(case when event_type = 'click' then 1 end), 0) as bigint) as click, cast(coalesce(sum(case when event_type = 'purchase' then 1 end), 0) as bigint) as purchase from events group by user_id")
def pivot_degree(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events", "user_id", "event_type").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).na.fill(0)


@query("percentile_degrees", "select quantile_cont(size, 0.5) as p50, quantile_cont(size, 0.9) as p90, quantile_cont(size, 0.99) as p99 from (select cast(count(*) as double) as size from {g1} group by src)")
def percentile_degrees(s: SparkSession, d: str) -> DataFrame:
    sized = adjacency(s, d, "g1").select(F.size("syms").cast("double").alias("size"))
    return sized.agg(*[F.expr(f"percentile(size, {q})").alias(f"p{round(100 * q)}") for q in (0.5, 0.9, 0.99)])


@query("approx_distinct_pairs")
def approx_distinct_pairs(s: SparkSession, d: str) -> DataFrame:
    return lists.adjacent_pairs(adjacency(s, d, "g2")).agg(F.approx_count_distinct(F.struct("a", "b")).alias("pairs"))


@query("array_overlap_lists", "select distinct a.o_orderkey as o1, b.o_orderkey as o2 from orders a join orders b on a.o_custkey = b.o_custkey and a.o_orderkey < b.o_orderkey join lineitem x on x.l_orderkey = a.o_orderkey join lineitem y on y.l_orderkey = b.o_orderkey and x.l_partkey = y.l_partkey")
def array_overlap_lists(s: SparkSession, d: str) -> DataFrame:
    """Orders of one customer that share a part, met under the part they share."""
    owner = table(s, d, "orders", "o_orderkey", "o_custkey")
    rows = adjacency(s, d, "g4").join(owner, F.col("node") == F.col("o_orderkey")).select("o_custkey", "node", F.explode("syms").alias("part"))
    right = rows.withColumnRenamed("node", "o2")
    return rows.withColumnRenamed("node", "o1").join(right, ["o_custkey", "part"]).where("o1 < o2").select("o1", "o2").distinct()


@query("map_symbol_counts", "select user_id as node, event_type, count(*) as n from events group by 1, 2")
def map_symbol_counts(s: SparkSession, d: str) -> DataFrame:
    counted = table(s, d, "events", "user_id", "event_type").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = counted.groupBy(F.col("user_id").alias("node")).agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("node", F.explode("m").alias("event_type", "n"))


@query("label_subgraph", "select src, dst from {g6} semi join (select doc_id as src from labels where quality = 1 and toxic = 0) l using (src)")
def label_subgraph(s: SparkSession, d: str) -> DataFrame:
    clean = table(s, d, "labels", "doc_id", "quality", "toxic").where("quality = 1 and toxic = 0").select(F.col("doc_id").alias("src"))
    return graph(s, d, "g6").join(clean, "src", "left_semi")


@query("symmetric_closure_g5", "select src, dst from {g5} union select dst, src from {g5}")
def symmetric_closure_g5(s: SparkSession, d: str) -> DataFrame:
    edges = graph(s, d, "g5")
    return edges.union(graphs.transpose(edges)).distinct()


# Streaming --------------------------------------------------------------------------------------------------
def _events(s: SparkSession, d: str) -> DataFrame:
    return streams.events(s, f"{d}/events.parquet")


_SEEN = "(select max(ts) - interval 1 hour as mark from events)"


@query("stream_windows_tumbling", f"select * from (select cast(time_bucket(interval 1 hour, ts) as timestamp) as start, event_type, count(*) as events from events group by 1, 2), {_SEEN} where start + interval 1 hour <= mark".replace("select * from (", "select cast(floor(epoch(start)) as bigint) as start, event_type, events from (", 1))
def stream_windows_tumbling(s: SparkSession, d: str) -> DataFrame:
    return streams.run_to_end(streams.tumbling(_events(s, d))).withColumn("start", F.col("start").cast("long"))


@query("stream_windows_sliding", f"select cast(floor(epoch(start)) as bigint) as start, event_type, events from (select cast(time_bucket(interval 30 minute, ts) - k * interval 30 minute as timestamp) as start, event_type, count(*) as events from events, (values (0), (1)) v(k) group by 1, 2), {_SEEN} where start + interval 1 hour <= mark")
def stream_windows_sliding(s: SparkSession, d: str) -> DataFrame:
    return streams.run_to_end(streams.tumbling(_events(s, d), slide="30 minutes")).withColumn("start", F.col("start").cast("long"))


@query("stream_windows_session", f"select user_id, cast(floor(epoch(start)) as bigint) as start, events from (select user_id, min(ts) as start, max(ts) + interval 30 minute as until, count(*) as events from (select *, sum(new) over (partition by user_id order by ts, event_id) as part from (select *, case when ts < lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute then 0 else 1 end as new from events)) group by user_id, part), {_SEEN} where until <= mark")
def stream_windows_session(s: SparkSession, d: str) -> DataFrame:
    return streams.run_to_end(streams.sessions(_events(s, d))).withColumn("start", F.col("start").cast("long"))


@query("stream_transitions", "select user_id, prev_id, event_id from (select user_id, lag(event_id) over (partition by user_id order by ts, event_id) as prev_id, event_id from events) where prev_id is not null")
def stream_transitions(s: SparkSession, d: str) -> DataFrame:
    return streams.run_to_end(streams.transitions(_events(s, d)))


@query("stream_append_pieces", "select distinct user_id as src, event_id % 1000 as dst from events")
def stream_append_pieces(s: SparkSession, d: str) -> DataFrame:
    """Each micro-batch's edges become a piece; the store is read as one graph."""
    materialise(s.range(1))
    folder = f"{s.conf.get('spark.checkpoint.dir', None) or s.sparkContext.getCheckpointDir()}/pieces-{uuid.uuid4().hex}"
    codec = CODECS["gaps_cdict_noptrs"]
    stream = _events(s, d).select(F.col("user_id").alias("src"), (F.col("event_id") % 1000).alias("dst"))
    stream.writeStream.foreachBatch(streams.append_pieces(codec, f"{folder}/store")).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return streams.read_appended(s, f"{folder}/store", codec)


@query("stream_edges_g5", "select distinct user_id as src, event_type as dst from events")
def stream_edges_g5(s: SparkSession, d: str) -> DataFrame:
    """User to event type, deduplicated inside the watermark by the stream and finally over all of it."""
    return streams.run_to_end(streams.edge_stream(_events(s, d), "user_id", "event_type")).select("src", "dst").distinct()
