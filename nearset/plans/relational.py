"""Driver queries of the relational operators around the methods, with their SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import sqlsurface
from ..functions.cluster import shared_folder
from ..operators import baselines, compare, measures, miner, support, textprep, windows
from ..sources.tables import load
from ..streaming.stream import stream_support
from . import sql
from .workloads import _OURS, _THEIRS, SQL, Q, _ours, _theirs, joined, pairs_of, seq_of

E = "events"
#: Stamps of a part of op_theta_pairs' join.
SPAN = 64


def query(name: str, oracle: str | None = None):
    def put(f):
        Q[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return put


@query("op_scan_prune", "SELECT event_type, count(*) AS n FROM events WHERE user_id < 100 GROUP BY event_type")
def _(spark, sf):
    return load(spark, sf, E).where(F.col("user_id") < 100).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("op_filter_predicates", "SELECT event_id FROM events WHERE event_type IN ('click', 'purchase') AND value BETWEEN 10 AND 50 AND user_id % 2 = 0")
def _(spark, sf):
    c = F.col
    return load(spark, sf, E).where(c("event_type").isin("click", "purchase") & c("value").between(10, 50) & (c("user_id") % 2 == 0)).select("event_id")


@query("op_null_safe", "SELECT count(*) AS n FROM events WHERE nullif(event_type, 'click') IS NOT DISTINCT FROM NULL")
def _(spark, sf):
    return load(spark, sf, E).where(F.nullif("event_type", F.lit("click")).eqNullSafe(F.lit(None))).agg(F.count(F.lit(1)).alias("n"))


@query("op_broadcast_dict", "SELECT r_name || '-' || p_type AS item, count(*) AS sup FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def _(spark, sf):
    t = lambda n: load(spark, sf, n)
    places = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 and 5 rows by definition
    lines = t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    named = lines.join(F.broadcast(places), F.col("s_nationkey") == F.col("n_nationkey"))
    return named.groupBy(F.concat_ws("-", "r_name", "p_type").alias("item")).agg(F.count(F.lit(1)).alias("sup"))


@query("op_sortmerge_orders", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(spark, sf):
    lines, orders = load(spark, sf, "lineitem").select("l_orderkey"), load(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
    return lines.hint("merge").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("op_range_pairs", f"WITH seq AS ({sql.sequence_sql('events_type')}), s AS (SELECT unnest(generate_series(1, 4)) AS d), a AS (SELECT item, t + d AS u FROM seq, s) SELECT least(a.item, b.item) || '|' || greatest(a.item, b.item) AS items, count(*) AS n FROM a JOIN seq b ON b.t = a.u WHERE a.item <> b.item GROUP BY 1")
def _(spark, sf):
    seq = seq_of(spark, sf, "events_type")
    r = 5
    near = seq.select(F.col("t").alias("u"), F.col("item").alias("other"), F.explode(F.array(*(F.floor(F.col("t") / r) + d for d in (-1, 0, 1)))).alias("b"))
    met = seq.withColumn("b", F.floor(F.col("t") / r)).join(near, "b").where((F.col("u") > F.col("t")) & (F.col("u") - F.col("t") < r) & (F.col("item") != F.col("other")))
    return met.groupBy(F.concat_ws("|", F.least("item", "other"), F.greatest("item", "other")).alias("items")).agg(F.count(F.lit(1)).alias("n"))


@query("op_asof_prev", "SELECT p.event_id, max(e.event_id) AS last_error FROM events p LEFT JOIN events e ON e.user_id = p.user_id AND e.event_type = 'error' AND e.event_id < p.event_id WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w)
    return load(spark, sf, E).withColumn("last_error", last).where(F.col("event_type") == "purchase").select("event_id", "last_error")


@query("op_semi_labels", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0)")
def _(spark, sf):
    good = load(spark, sf, "labels").where((F.col("quality") == 1) & (F.col("toxic") == 0))
    return load(spark, sf, "documents").join(good, "doc_id", "left_semi").select("doc_id")


@query("op_distinct_alphabet", "SELECT count(DISTINCT event_type) AS alphabet, count(DISTINCT user_id) AS users FROM events")
def _(spark, sf):
    return load(spark, sf, E).agg(F.count_distinct("event_type").alias("alphabet"), F.count_distinct("user_id").alias("users"))


@query("op_approx_alphabet")
def _(spark, sf):
    return load(spark, sf, E).agg(F.approx_count_distinct("user_id").alias("users"))


_DAY = "CAST(date_trunc('day', ts) AS DATE)"
for kind, grouping in (("rollup", f"ROLLUP (event_type, {_DAY})"), ("cube", f"CUBE (event_type, {_DAY})")):

    @query(f"op_{kind}_support", f"SELECT event_type, CAST({_DAY} AS VARCHAR) AS day, count(*) AS sup FROM events GROUP BY {grouping}")
    def _(spark, sf, kind=kind):
        e = load(spark, sf, E).withColumn("day", F.to_date("ts"))
        return getattr(e, kind)("event_type", "day").agg(F.count(F.lit(1)).alias("sup")).select("event_type", F.col("day").cast("string").alias("day"), "sup")


@query("op_grouping_sets_support", "SELECT event_type, user_id, count(*) AS sup FROM events GROUP BY GROUPING SETS ((event_type), (user_id), ())")
def _(spark, sf):
    load(spark, sf, E).createOrReplaceTempView("nearset_events")
    return spark.sql("SELECT event_type, user_id, count(*) AS sup FROM nearset_events GROUP BY GROUPING SETS ((event_type), (user_id), ())")


@query("op_pivot_types", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error FROM events GROUP BY user_id HAVING count(*) FILTER (event_type IN ('click', 'error')) > 0")
def _(spark, sf):
    e = load(spark, sf, E).where(F.col("event_type").isin("click", "error"))
    return e.groupBy("user_id").pivot("event_type", ["click", "error"]).agg(F.count(F.lit(1))).na.fill(0)


@query("op_rank_family", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate)")
def _(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate")
    return load(spark, sf, "orders").select("o_orderkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"))


@query("op_lag_gap", f"WITH seq AS ({sql.sequence_sql('events_type')}) SELECT item, max(t - was) AS gap FROM (SELECT item, t, lag(t) OVER (PARTITION BY item ORDER BY t) AS was FROM seq) GROUP BY item")
def _(spark, sf):
    w = Window.partitionBy("item").orderBy("t")
    seq = seq_of(spark, sf, "events_type").withColumn("was", F.lag("t").over(w))
    return seq.groupBy("item").agg(F.max(F.col("t") - F.col("was")).alias("gap"))


@query("op_range_frame_count", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 200 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-200, Window.currentRow)
    return load(spark, sf, E).select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@query("op_topk_items", "SELECT user_id, count(*) AS sup FROM events GROUP BY user_id ORDER BY sup DESC, user_id LIMIT 10")
def _(spark, sf):
    return load(spark, sf, E).groupBy("user_id").agg(F.count(F.lit(1)).alias("sup")).orderBy(F.desc("sup"), "user_id").limit(10)


for kind, word in (("intersect", "INTERSECT"), ("except", "EXCEPT"), ("union", "UNION")):

    @query(f"op_{kind}_users", f"SELECT user_id FROM events WHERE event_type = 'click' AND value > 60 {word} SELECT user_id FROM events WHERE event_type = 'error' AND value > 60")
    def _(spark, sf, kind=kind):
        a, b = (load(spark, sf, E).where((F.col("event_type") == n) & (F.col("value") > 60)).select("user_id") for n in ("click", "error"))
        return {"intersect": a.intersect, "except": lambda o: a.subtract(o), "union": lambda o: a.union(o).distinct()}[kind](b)


@query("op_json_props", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return load(spark, sf, E).groupBy(F.from_json("props", "k int")["k"].cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("op_array_functions", "SELECT doc_id, len(list_distinct(t)) AS words, coalesce(list_contains(t, 'the'), FALSE) AS has FROM (SELECT doc_id, " + sql.TOKENS.format("text") + " AS t FROM documents)")
def _(spark, sf):
    from ..operators.textprep import token_array

    t = load(spark, sf, "documents").select("doc_id", token_array(F.col("text")).alias("t"))
    return t.select("doc_id", F.size(F.array_distinct("t")).cast("long").alias("words"), F.array_contains("t", "the").alias("has"))


@query("op_map_last_seen", "SELECT user_id, CAST(max(event_id) FILTER (event_type = 'click') AS BIGINT) AS click FROM events GROUP BY user_id")
def _(spark, sf):
    per = load(spark, sf, E).groupBy("user_id", "event_type").agg(F.max("event_id").alias("last"))
    seen = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "last"))).alias("m"))
    return seen.select("user_id", F.try_element_at("m", F.lit("click")).alias("click"))


@query("op_date_buckets", "SELECT CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m, count(*) AS n FROM orders GROUP BY 1, 2")
def _(spark, sf):
    return load(spark, sf, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count(F.lit(1)).alias("n"))


def _windows(name: str, oracle: str | None, **how):
    @query(name, oracle)
    def _(spark, sf):
        w = stream_support(load(spark, sf, E), item="event_type", **how)
        return w.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "item", "sup")


_windows("op_tumbling_support", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type AS item, count(*) AS sup FROM events GROUP BY 1, 2", kind="tumbling", size="1 day")
_windows("op_sliding_support", "SELECT strftime(date_trunc('day', ts) - to_days(d), '%Y-%m-%d %H:%M:%S') AS start, event_type AS item, count(*) AS sup FROM events, (SELECT unnest([0, 1]) AS d) GROUP BY 1, 2", kind="sliding", size="2 days", slide="1 day")
_windows("op_session_support", "WITH g AS (SELECT event_type, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY event_type ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events), n AS (SELECT event_type, ts, sum(new) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS i FROM g) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, event_type AS item, count(*) AS sup FROM n GROUP BY event_type, i", kind="session", gap="2 hours")


@query("op_udf_stem")
def _(spark, sf):
    from ..operators.textprep import stem_vocabulary, tokens

    vocabulary = stem_vocabulary(tokens(load(spark, sf, "benchmark"), "text", "item_id"))
    return vocabulary.groupBy("stem").agg(F.count(F.lit(1)).alias("words"))


_SPANS = """e AS (SELECT conv_id, turn, role FROM conversations WHERE {0}),
k AS (SELECT conv_id, count(DISTINCT role) AS k FROM e GROUP BY conv_id),
v AS (SELECT a.conv_id, a.turn AS s, b.turn AS e FROM e a JOIN e b ON a.conv_id = b.conv_id AND b.turn >= a.turn JOIN e c ON c.conv_id = a.conv_id AND c.turn BETWEEN a.turn AND b.turn JOIN k ON k.conv_id = a.conv_id GROUP BY a.conv_id, a.turn, b.turn, k.k HAVING count(DISTINCT c.role) = {1})"""


@query("op_udaf_cohesion", f"WITH {_SPANS.format('role IS NOT NULL', 'k.k')}, w AS (SELECT e.conv_id, e.turn, min(greatest(v.e, e.turn) - least(v.s, e.turn) + 1) AS w FROM e JOIN v USING (conv_id) GROUP BY e.conv_id, e.turn) SELECT CAST(w.conv_id AS VARCHAR) AS seq_id, round(CAST(max(k) * count(*) AS DOUBLE) / CAST(sum(w) AS DOUBLE), 9) AS cohesion FROM w JOIN k USING (conv_id) GROUP BY w.conv_id")
def _(spark, sf):
    few = load(spark, sf, "conversations").select(F.col("conv_id").cast("string").alias("seq_id"), F.col("turn").alias("t"), F.col("role").alias("item"))
    return few.groupBy("seq_id").agg(F.round(sqlsurface.cohesion_agg()("item", "t"), 9).alias("cohesion"))


def _conversations_view(spark, sf) -> None:
    """One row for each conversation, with its roles and turns as arrays."""
    each = load(spark, sf, "conversations").where(F.col("role").isNotNull()).groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("e"))
    each.select("conv_id", F.col("e.role").alias("items"), F.col("e.turn").alias("stamps")).createOrReplaceTempView("nearset_conversations")


@query("op_udtf_windows", f"WITH {_SPANS.format("role IN ('assistant', 'user')", '2')} SELECT conv_id, s, e FROM v WHERE NOT EXISTS (SELECT 1 FROM v o WHERE o.conv_id = v.conv_id AND o.s >= v.s AND o.e <= v.e AND (o.s > v.s OR o.e < v.e))")
def _(spark, sf):
    sqlsurface.register(spark)
    _conversations_view(spark, sf)
    return spark.sql("SELECT conv_id, w.s, w.e FROM nearset_conversations, LATERAL minimal_windows(items, stamps, array('assistant', 'user')) w")


@query("op_udtf_trace")
def _(spark, sf):
    """The pass over each conversation step by step: the events of two roles, their neighbours and the widths so far."""
    sqlsurface.register(spark)
    _conversations_view(spark, sf)
    return spark.sql("SELECT conv_id, w.* FROM nearset_conversations, LATERAL scan_trace(items, stamps, array('assistant', 'user')) w")


@query("op_min_occurrence", f"WITH {_SPANS.format("role IN ('assistant', 'user')", '2')} SELECT e.conv_id, e.turn AS t, min(greatest(v.e, e.turn) - least(v.s, e.turn) + 1) AS w FROM e JOIN v USING (conv_id) GROUP BY e.conv_id, e.turn")
def _(spark, sf):
    sqlsurface.register(spark)
    _conversations_view(spark, sf)
    every = spark.sql("SELECT conv_id, explode(stamps) AS t, min_occurrence(items, stamps, array('assistant', 'user')) AS w FROM nearset_conversations")
    return every.select("conv_id", "t", F.try_element_at("w", F.col("t")).alias("w")).where(F.col("w").isNotNull())


@query("op_sql_entry", sql.mine_sql("roles", (2, 3), 1, 1, 4))
def _(spark, sf):
    from .workloads import patterns_out

    seq_of(spark, sf, "roles").createOrReplaceTempView("nearset_roles")
    return patterns_out(sqlsurface.mine_view(spark, "nearset_roles", 1, "0.25", None))


@query("op_recursive_cte", "WITH RECURSIVE f AS (SELECT count(DISTINCT event_type) AS f FROM events), r AS (SELECT CAST(1 AS BIGINT) AS k, f AS sets, f FROM f UNION ALL SELECT k + 1, CAST(sets * (f - k) // (k + 1) AS BIGINT), f FROM r WHERE k < f) SELECT k, sets FROM r")
def _(spark, sf):
    """Sets of each size over the event types: the space that a search goes through."""
    load(spark, sf, E).createOrReplaceTempView("nearset_events")
    return spark.sql("WITH RECURSIVE r(k, sets, f) AS (SELECT 1L, count(DISTINCT event_type), count(DISTINCT event_type) FROM nearset_events UNION ALL SELECT k + 1, sets * (f - k) DIV (k + 1), f FROM r WHERE k < f) SELECT k, sets FROM r")


@query("op_theta_pairs", f"WITH {sql.sets_sql('roles', (2,), 1)} SELECT array_to_string(xs, '|') AS items, t, w FROM w2 JOIN c2 USING (cid)")
def _(spark, sf):
    """Minimal occurrences as the least extension of a minimal window to the stamp: a join without equal stamps.

    Both ends of minimal windows increase, and none of a pair has an occurrence of it inside. So of the windows that end
    by a stamp the last one is nearest, and of those that start from it the first: each window is joined with the stamps
    up to the end of the next one and back to the start of the one before, by parts of SPAN stamps.
    """
    seq = seq_of(spark, sf, "roles")
    cand = pairs_of(seq)
    order = Window.partitionBy("x", "_part").orderBy("e")
    wins = windows.minimal_windows(seq, cand, 2, bucket=SPAN).select("x", "s", "e").withColumn("_part", F.floor(F.col("e") / SPAN))
    parts = wins.groupBy("x", "_part").agg(F.max("s").alias("_s"), F.min("e").alias("_e"))
    chain = Window.partitionBy("x").orderBy("_part")  # a row for each part
    parts = parts.select("x", "_part", F.lag("_s").over(chain).alias("_before"), F.lead("_e").over(chain).alias("_after"))
    ends = seq.agg(F.min("t").alias("_first"), F.max("t").alias("_last"))  # one row
    near = wins.join(parts, ["x", "_part"]).crossJoin(F.broadcast(ends))
    low = F.coalesce(F.lag("s").over(order) + 1, F.col("_before") + 1, F.col("_first"))
    high = F.coalesce(F.lead("e").over(order) - 1, F.col("_after") - 1, F.col("_last"))
    near = near.select("x", "s", "e", low.alias("low"), high.alias("high"))
    near = near.withColumn("_part", F.explode(F.sequence(F.floor(F.col("low") / SPAN), F.floor(F.col("high") / SPAN))))
    own = support.occurrences(seq, cand.drop("seq_id")).select("x", "t", F.floor(F.col("t") / SPAN).alias("_part"))
    met = own.join(near, ["x", "_part"]).where((F.col("t") >= F.col("low")) & (F.col("t") <= F.col("high")))
    near = met.select("x", "t", (F.greatest("e", "t") - F.least("s", "t") + 1).alias("w"))
    return near.groupBy("x", "t").agg(F.min("w").alias("w")).select(joined("x").alias("items"), "t", "w")


@query("op_anti_stopwords", f"SELECT token, count(*) AS n FROM ({sql._tokens('benchmark', 'item_id', 'text')}) WHERE token NOT IN {sql._stops()} GROUP BY token")
def _(spark, sf):
    words = textprep.tokens(load(spark, sf, "benchmark"), "text", "item_id")
    return textprep.drop_stop_words(words).groupBy("token").agg(F.count(F.lit(1)).alias("n"))


@query("op_posexplode_tokens", sql._tokens("benchmark", "item_id", "text"))
def _(spark, sf):
    return textprep.tokens(load(spark, sf, "benchmark"), "text", "item_id").select("doc", "token", F.col("pos").cast("long").alias("pos"))


@query("op_prefix_selfjoin", f"WITH {sql.sets_sql('events_type', (2,), 1)}, l AS (SELECT xs[1] AS a, xs[2] AS b FROM s2 WHERE 2 * n * 1000 >= s * 525) SELECT p.a || '|' || p.b || '|' || q.b AS items FROM l p JOIN l q ON p.a = q.a AND p.b < q.b JOIN l r ON r.a = p.b AND r.b = q.b")
def _(spark, sf):
    """Triples all of whose pairs have a cohesion of 0.525 or more."""
    seq = seq_of(spark, sf, "events_type")
    pairs = measures.cohesion(seq, pairs_of(seq), 2).where(F.col("k") * F.col("n") * 1000 >= F.col("s") * 525)
    return baselines.apriori_candidates(pairs.select("seq_id", "x"), 2).join(pairs.select("seq_id", F.col("x").alias("y")), "seq_id").where((F.element_at("y", 1) == F.element_at("x", 2)) & (F.element_at("y", 2) == F.element_at("x", 3))).select(joined("x").alias("items"))


@query("op_pivot_overlap", f"WITH {_OURS}, {_THEIRS}, k AS (SELECT unnest([10, 50, 100]) AS k) SELECT CAST(k AS BIGINT) AS k, count(t.items) AS window_freq FROM k LEFT JOIN (SELECT o.items, greatest(o.rank, t.rank) AS at FROM ours o JOIN theirs t USING (items)) t ON t.at <= k GROUP BY k")
def _(spark, sf):
    found = compare.overlap(_ours(spark, sf), _theirs(spark, sf, "window_freq"), (10, 50, 100))
    return found.groupBy(F.col("k").cast("long").alias("k")).pivot("method", ["window_freq"]).agg(F.first("common"))


@query("op_running_last", "SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN value END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS last FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return load(spark, sf, E).select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(w).alias("last"))


@query("op_union_levels", f"WITH {sql.sets_sql('events_type', (2,), 1)} SELECT item AS items, CAST(1 AS BIGINT) AS size, sup AS n FROM freq UNION ALL SELECT items, CAST(2 AS BIGINT), n FROM s2")
def _(spark, sf):
    seq = seq_of(spark, sf, "events_type")
    one = support.item_support(seq).select(F.col("item").alias("items"), F.lit(1).cast("long").alias("size"), F.col("sup").alias("n"))
    two = support.occurrences(seq, pairs_of(seq).drop("seq_id")).groupBy("x").agg(F.count(F.lit(1)).alias("n"))
    return one.unionByName(two.select(joined("x").alias("items"), F.lit(2).cast("long").alias("size"), "n"))


for kind, word in (("intersect", "INTERSECT"), ("except", "EXCEPT")):

    @query(f"op_{kind}_settings", f"SELECT items FROM ({sql.mine_sql('roles', (2, 3), 1, 1, 4)}) {word} SELECT items FROM ({sql.mine_sql('roles', (2, 3), 1, 9, 10)})")
    def _(spark, sf, kind=kind):
        """Cohesive sets of roles at one threshold that are, or are not, found at a higher one."""
        seq = seq_of(spark, sf, "roles")
        low, high = (miner.mine_cohesive(seq, 1, c, None).select(joined().alias("items")) for c in ("0.25", "0.9"))
        return low.intersect(high) if kind == "intersect" else low.subtract(high)


@query("op_stream_equals_batch")
def _(spark, sf):
    """Supports of the event types by day, from a stream over the events' files and from the table."""
    table = load(spark, sf, E)
    counts = lambda df: stream_support(df, "tumbling", "1 day", item="event_type").select("start", "item", "sup")
    stream = spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 1).parquet(f"{sf}/event*.parquet")
    name = f"nearset_stream_{uuid.uuid4().hex}"
    run = counts(stream).writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"{shared_folder(spark)}/{name}").start()
    run.awaitTermination()
    batch = counts(table).withColumnRenamed("sup", "batch")
    both = batch.join(spark.table(name).withColumnRenamed("sup", "stream"), ["start", "item"], "full")
    return both.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "item", "batch", "stream")
