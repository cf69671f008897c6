"""Driver queries of the reference's own methods and experiments, over whole tables, with their SQL."""

from __future__ import annotations

from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bounds
from ..functions.cluster import cut, written
from ..operators import baselines, compare, measures, miner, sequence, support, textprep, windows
from ..sources.tables import load
from . import sql

WINDOW = 15

# --- sequences


def seq_of(spark: SparkSession, sf: str, name: str) -> DataFrame:
    t = lambda n: load(spark, sf, n)
    if name == "events_type":
        return sequence.to_sequence(t("events"), "event_type", ["ts", "event_id"])
    if name == "events_user":
        return sequence.to_sequence(t("events"), "user_id", ["ts", "event_id"])
    if name == "events_type_k":
        return sequence.to_sequence(textprep.item_from_props(t("events")), "item", ["ts", "event_id"])
    if name == "lineitem_brand":
        lines = t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
        return sequence.to_sequence(lines, "p_brand", ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])
    if name == "orders_priority":
        return sequence.to_sequence(t("orders"), "o_orderpriority", ["o_orderdate", "o_orderkey"])
    if name == "roles":
        return sequence.to_sequence(t("conversations"), "role", ["conv_id", "turn"])
    if name == "embedding_label":
        return sequence.to_sequence(t("embeddings"), "label", ["vec_id"])
    if name == "benchmark":
        return textprep.corpus_sequence(t("benchmark"), id_column="item_id", language=None)
    if name == "documents":
        return textprep.corpus_sequence(t("documents").where(F.col("lang") == "en"))
    if name == "documents_all":
        return textprep.every_sequence(t("documents"))
    if name == "conversations":
        words = t("conversations").select("conv_id", "turn", F.posexplode(textprep.token_array(F.col("text"))).alias("pos", "token"))
        return sequence.to_sequence(words, "token", ["turn", "pos"], seq_id="conv_id")
    raise KeyError(name)


def pairs_of(seq: DataFrame, k: int = 2, min_sup: int = 1) -> DataFrame:
    """All sets of k frequent items, for small alphabets."""
    return baselines.all_sets(seq, k, min_sup)[-1][1].select("seq_id", F.array_sort("x").alias("x"))


# --- output forms: strings, BIGINT and rounded doubles


def joined(c: str = "items"):
    return F.concat_ws("|", F.array_sort(c))


def patterns_out(p: DataFrame, keyed: bool = False) -> DataFrame:
    return p.select(
        *(["seq_id"] if keyed else []),
        joined().alias("items"),
        F.col("size").cast("long").alias("size"),
        F.col("n_occ").cast("long").alias("n_occ"),
        F.col("sum_w").cast("long").alias("sum_w"),
        F.round("cohesion", 9).alias("cohesion"),
    )


def base_out(p: DataFrame) -> DataFrame:
    return p.select(joined().alias("items"), F.round("value", 6).alias("value"), F.col("sup_sum").cast("long").alias("sup_sum"))


Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def put(f):
        Q[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return put


def _seq(name: str) -> str:
    return f"WITH seq AS ({sql.sequence_sql(name)}) "


# --- preparation


@query("sequence_rank", sql.sequence_sql("events_type"))
def _(spark, sf):
    return seq_of(spark, sf, "events_type")


@query("sequence_stamp_check", "SELECT count(*) AS events, CAST(count(*) - count(DISTINCT event_id) AS BIGINT) AS violations FROM events")
def _(spark, sf):
    e = load(spark, sf, "events").select(F.lit("").alias("seq_id"), F.col("event_id").alias("t"), F.col("event_type").alias("item"))
    return sequence.strictness(e)


@query("tokens_en", sql._tokens("documents", "doc_id", "text", "lang = 'en'"))
def _(spark, sf):
    return textprep.tokens(load(spark, sf, "documents").where(F.col("lang") == "en"), "text", "doc_id").select("doc", "token", F.col("pos").cast("long").alias("pos"))


@query("stop_words_removed", f"SELECT doc, count(*) AS n FROM ({sql._tokens('documents', 'doc_id', 'text', "lang = 'en'")}) WHERE token NOT IN {sql._stops()} GROUP BY doc")
def _(spark, sf):
    toks = textprep.tokens(load(spark, sf, "documents").where(F.col("lang") == "en"), "text", "doc_id")
    return textprep.drop_stop_words(toks).groupBy("doc").agg(F.count(F.lit(1)).alias("n"))


@query("corpus_stats", _seq("documents") + "SELECT count(*) AS length, count(DISTINCT item) AS alphabet FROM seq")
def _(spark, sf):
    return sequence.sequence_stats(seq_of(spark, sf, "documents")).select("length", "alphabet")


@query("corpus_stats_stemmed")
def _(spark, sf):
    return sequence.sequence_stats(textprep.every_sequence(load(spark, sf, "documents"), stems=True)).select("length", "alphabet")


@query("pages_text_stats", "SELECT count(*) AS pages, CAST(sum(len(" + sql.TOKENS.format(r"regexp_replace(regexp_replace(html, '<(script|style)\b[^>]*>.*?</(script|style)\s*>', ' ', 'gis'), '<!--.*?-->|<[^>]*>', ' ', 'gs')") + ")) AS BIGINT) AS tokens FROM pages")
def _(spark, sf):
    text = textprep.token_array(textprep.strip_tags(F.col("html")))
    return load(spark, sf, "pages").agg(F.count(F.lit(1)).alias("pages"), F.sum(F.size(text)).cast("long").alias("tokens"))


# --- supports

FREQ = "freq AS (SELECT item, count(*) AS sup FROM seq GROUP BY item HAVING count(*) >= {0})"


@query("item_support", _seq("documents") + "SELECT item, count(*) AS sup FROM seq GROUP BY item")
def _(spark, sf):
    return support.item_support(seq_of(spark, sf, "documents")).select("item", "sup")


@query("frequent_items", _seq("documents") + "SELECT item, count(*) AS sup, row_number() OVER (ORDER BY count(*), item) AS rank FROM seq GROUP BY item HAVING count(*) >= 20")
def _(spark, sf):
    return support.frequent_items(seq_of(spark, sf, "documents"), 20).select("item", "sup", F.col("rank").cast("long").alias("rank"))


@query("restricted_sequence", f"{_seq('documents')[:-1]}, {FREQ.format(50)} SELECT t, item FROM seq JOIN freq USING (item)")
def _(spark, sf):
    seq = seq_of(spark, sf, "documents")
    freq = support.frequent_items(seq, 50)
    return support.restrict(seq, freq).join(freq, ["seq_id", "rank"]).select("t", "item")


@query("postings", f"{_seq('documents')[:-1]}, {FREQ.format(100)} SELECT item, string_agg(CAST(t AS VARCHAR), ',' ORDER BY t) AS ts FROM seq JOIN freq USING (item) GROUP BY item")
def _(spark, sf):
    seq = seq_of(spark, sf, "documents")
    freq = support.frequent_items(seq, 100)
    lists = support.postings(support.restrict(seq, freq))
    return lists.join(freq, ["seq_id", "rank"]).select("item", F.concat_ws(",", F.transform("ts", lambda t: t.cast("string"))).alias("ts"))


@query("candidate_occurrences", f"{_seq('events_type')[:-1]}, {FREQ.format(1)} SELECT a.item || '|' || b.item AS items, a.sup + b.sup AS n FROM freq a JOIN freq b ON a.item < b.item")
def _(spark, sf):
    seq = seq_of(spark, sf, "events_type")
    found = support.occurrences(seq, pairs_of(seq).drop("seq_id")).groupBy("x").agg(F.count(F.lit(1)).alias("n"))
    return found.select(joined("x").alias("items"), "n")


# --- windows and cohesion on the event types


def _events(spark, sf, k: int):
    seq = seq_of(spark, sf, "events_type")
    return seq, pairs_of(seq, k)


def _widths(k: int):
    @query(f"min_occurrences_k{k}", f"WITH {sql.sets_sql('events_type', (k,), 1)} SELECT array_to_string(c.xs, '|') AS items, t, w FROM w{k} JOIN c{k} c USING (cid)")
    def _(spark, sf):
        seq, cand = _events(spark, sf, k)
        return windows.min_occurrences(seq, cand, k).select(joined("x").alias("items"), "t", "w")


_widths(2)
_widths(3)


@query("pair_occurrences", f"WITH {sql.sets_sql('roles', (2,), 1)} SELECT array_to_string(c.xs, '|') AS items, t, w FROM w2 JOIN c2 c USING (cid)")
def _(spark, sf):
    seq = seq_of(spark, sf, "roles")
    return windows.pair_occurrences(seq, pairs_of(seq)).select(joined("x").alias("items"), "t", "w")


@query("sum_windows", f"WITH {sql.sets_sql('events_type', (2, 3), 1)} SELECT items, n, s FROM sums")
def _(spark, sf):
    out = None
    for k in (2, 3):
        seq, cand = _events(spark, sf, k)
        own = windows.sum_windows(windows.min_occurrences(seq, cand, k)).select(joined("x").alias("items"), "n", F.col("s").cast("long").alias("s"))
        out = own if out is None else out.unionByName(own)
    return out


@query("mean_window", f"WITH {sql.sets_sql('events_type', (2,), 1)} SELECT items, round(CAST(s AS DOUBLE) / n, 9) AS mean_w FROM sums")
def _(spark, sf):
    seq, cand = _events(spark, sf, 2)
    return measures.cohesion(seq, cand, 2).select(joined("x").alias("items"), F.round("mean_w", 9).alias("mean_w"))


def _cohesion(name: str, table: str, k: int, bucket: int | None = None):
    @query(name, f"WITH {sql.sets_sql(table, (k,), 1)} SELECT items, round(CAST(k * n AS DOUBLE) / s, 9) AS cohesion FROM sums")
    def _(spark, sf):
        seq = seq_of(spark, sf, table)
        return measures.cohesion(seq, pairs_of(seq, k), k, bucket=bucket).select(joined("x").alias("items"), F.round("cohesion", 9).alias("cohesion"))


_cohesion("cohesion_pairs", "events_type", 2)
_cohesion("cohesion_triples", "events_type", 3)
_cohesion("cohesion_stretches", "events_type", 3, 1000)
_cohesion("roles_cohesion", "roles", 2)
_cohesion("orders_priority_cohesion", "orders_priority", 2)
_cohesion("embedding_label_cohesion", "embedding_label", 2)
_cohesion("events_type_cohesion", "events_type", 4)


@query("lineitem_brand_pairs", f"WITH {sql.close_sql('lineitem_brand', (2,), 1)} SELECT items, round(CAST(k * n AS DOUBLE) / s, 9) AS cohesion FROM sums")
def _(spark, sf):
    seq = seq_of(spark, sf, "lineitem_brand")
    return measures.cohesion(seq, pairs_of(seq), 2).select(joined("x").alias("items"), F.round("cohesion", 9).alias("cohesion"))


@query("props_type_support", f"WITH seq AS ({sql.sequence_sql('events_type_k')}) SELECT item, count(*) AS sup FROM seq GROUP BY item")
def _(spark, sf):
    return support.item_support(seq_of(spark, sf, "events_type_k")).select("item", "sup")


@query("set_is_frequent", f"{_seq('events_type')[:-1]}, {FREQ.format(1)} SELECT a.item || '|' || b.item AS items, a.sup >= (SELECT avg(sup) FROM freq) AND b.sup >= (SELECT avg(sup) FROM freq) AS frequent FROM freq a JOIN freq b ON a.item < b.item WHERE a.sup >= (SELECT avg(sup) FROM freq) OR b.sup >= (SELECT avg(sup) FROM freq)")
def _(spark, sf):
    """Pairs with an item of at least the mean support, and whether both have it."""
    seq = seq_of(spark, sf, "events_type")
    sup = support.item_support(seq)
    floor = -(-sup.agg(F.sum("sup")).first()[0] // sup.count())
    return support.is_frequent(pairs_of(seq).drop("seq_id"), sup, floor).select(joined("x").alias("items"), "frequent")


@query("minimal_windows", f"WITH {sql.sets_sql('events_type', (2,), 1)} SELECT array_to_string(c.xs, '|') AS items, s, e FROM m2 JOIN c2 c USING (cid)")
def _(spark, sf):
    seq, cand = _events(spark, sf, 2)
    return windows.minimal_windows(seq, cand, 2).select(joined("x").alias("items"), "s", "e")


@query("perfect_sets", f"WITH {sql.sets_sql('roles', (2,), 1)}, g AS (SELECT cid, min(w) AS a, max(w) AS b FROM w2 GROUP BY cid) SELECT array_to_string(xs, '|') AS items, a = 2 AND b = 2 AS perfect FROM g JOIN c2 USING (cid)")
def _(spark, sf):
    seq = seq_of(spark, sf, "roles")
    sums = windows.sum_windows(windows.min_occurrences(seq, pairs_of(seq), 2))
    return sums.select(joined("x").alias("items"), ((F.col("w_min") == F.col("k")) & (F.col("w_max") == F.col("k"))).alias("perfect"))


# --- bounds on pairs of event types; F is ranked by support, X = {F[i], F[j]}, what may be added is F[j + 1 ..]

M = 4
_RANKED = "r AS (SELECT item, sup, row_number() OVER (ORDER BY sup, item) AS rank FROM freq), f AS (SELECT count(*) AS f FROM freq)"
_PAIRS = f"""WITH {sql.sets_sql("events_type", (2,), 1)}, {_RANKED},
p AS (SELECT items, n, s, greatest(x.rank, y.rank) AS last FROM s2 JOIN r x ON x.item = xs[1] JOIN r y ON y.item = xs[2]),
b AS (SELECT items, n, s, last, least({M}, 2 + f - last) AS m, coalesce((SELECT sum(sup) FROM (SELECT sup FROM r WHERE r.rank > last ORDER BY sup DESC, rank LIMIT {M - 2})), 0) AS more FROM p, f)"""


def _bounds(spark, sf):
    """items, n, s, last, m, more of each pair of event types."""
    seq = seq_of(spark, sf, "events_type")
    search = miner.Search(seq, miner.MineSpec.of(1, 0.5, M))
    level = search.sums(search.every_pair().select("seq_id", F.array("a", "b").alias("x")), 2)
    left = F.col("f") - F.col("last")
    more = F.when(left > 0, F.element_at("top", F.least(left, F.lit(M - 2)))).otherwise(0)
    both = level.join(search.tops, "seq_id").withColumn("m", F.least(F.lit(M), 2 + left)).withColumn("more", more)
    names = search.named(level.select("seq_id", "x"))
    return both.join(names, ["seq_id", "x"]).select(joined().alias("items"), "n", F.col("s").cast("long").alias("s"), "last", "m", "more"), search, level


@query("n_max_levels", f"WITH seq AS ({sql.sequence_sql('events_type')}), {FREQ.format(1)}, {_RANKED} SELECT (SELECT f FROM f) - rank + 1 AS r, CAST(sum(sup) OVER (ORDER BY rank DESC) AS BIGINT) AS most FROM r")
def _(spark, sf):
    search = miner.Search(seq_of(spark, sf, "events_type"), miner.MineSpec.of(1, 0.5, None))
    return search.tops.select(F.posexplode("top").alias("pos", "most")).select((F.col("pos") + 1).cast("long").alias("r"), "most")


@query("c_max_pairs", _PAIRS + " SELECT items, round(CAST(m * (n + more) AS DOUBLE) / (s + m * more), 9) AS c_max FROM b")
def _(spark, sf):
    b, _, _ = _bounds(spark, sf)
    return b.select("items", F.round((F.col("m") * (F.col("n") + F.col("more"))).cast("double") / (F.col("s") + F.col("m") * F.col("more")), 9).alias("c_max"))


@query("w_max_pairs", _PAIRS + " SELECT items, round(m * (n + more * CAST(0.5 AS DOUBLE)) / CAST(0.5 AS DOUBLE), 6) AS w_max FROM b")
def _(spark, sf):
    b, _, _ = _bounds(spark, sf)
    return b.select("items", F.round(F.col("m") * (F.col("n") + F.col("more") * F.lit(0.5)) / F.lit(0.5), 6).alias("w_max"))


_TOPS = "tops AS (SELECT row_number() OVER (ORDER BY sup DESC, rank DESC) AS r, sum(sup) OVER (ORDER BY sup DESC, rank DESC ROWS UNBOUNDED PRECEDING) AS top FROM r)"


@query("child_cut", f"{_PAIRS}, {_TOPS} SELECT items, CAST(coalesce(f + 1 - min(CASE WHEN (2 + r) * (n + top) * 20 >= (s + (2 + r) * top) * 11 THEN r END), 0) AS BIGINT) AS cut FROM b, f, tops WHERE r <= {M - 2} AND r <= f GROUP BY items, f")
def _(spark, sf):
    _, search, level = _bounds(spark, sf)
    names = search.named(level.select("seq_id", "x"))
    return search.with_cut(level, 2, Fraction(11, 20)).join(names, ["seq_id", "x"]).select(joined().alias("items"), F.col("cut").cast("long").alias("cut"))


_GAP = f"""{_PAIRS.replace(sql.sets_sql("events_type", (2,), 1), sql.sets_sql("events_type", (2, 3, 4), 1))},
e AS (SELECT items, CAST(k * n AS DOUBLE) / s AS coh, unnest(string_split(items, '|')) AS item FROM sums),
h AS (SELECT e.items, e.coh, array_to_string(list_sort(list(e.item ORDER BY r.rank)[1:2]), '|') AS head FROM e JOIN r USING (item) GROUP BY e.items, e.coh),
best AS (SELECT head, max(coh) AS best FROM h GROUP BY head)
SELECT items, round(CAST(m * (n + more) AS DOUBLE) / (s + m * more), 9) AS c_max, round(best, 9) AS best, round(CAST(m * (n + more) AS DOUBLE) / (s + m * more) - best, 9) AS gap FROM b JOIN best ON head = items"""


@query("bound_gap", _GAP)
def _(spark, sf):
    """Bound of each pair less the best cohesion among it and the sets it grows into, on the event types."""
    seq = seq_of(spark, sf, "events_type")
    b, search, _ = _bounds(spark, sf)
    bound = b.select("items", ((F.col("m") * (F.col("n") + F.col("more"))).cast("double") / (F.col("s") + F.col("m") * F.col("more"))).alias("c_max"))
    every = miner.mine_cohesive(seq, 1, 0.01, M, prune=False).select("items", "cohesion")
    rank = search.freq.select("item", "rank")
    ranked = every.select("items", "cohesion", F.explode("items").alias("item")).join(rank, "item").groupBy("items", "cohesion").agg(F.array_sort(F.collect_list(F.struct("rank", "item"))).alias("r"))
    heads = ranked.select(F.concat_ws("|", F.array_sort(F.transform(F.slice("r", 1, 2), lambda e: e["item"]))).alias("items"), "cohesion").groupBy("items").agg(F.max("cohesion").alias("best"))
    return bound.join(heads, "items").select("items", F.round("c_max", 9).alias("c_max"), F.round("best", 9).alias("best"), F.round(F.col("c_max") - F.col("best"), 9).alias("gap"))


# --- the miner


def _mine(name: str, table: str, min_sup: int, num: int, den: int, m: int | None, oracle: str | None, keyed: bool = False, **switches):
    @query(name, oracle)
    def _(spark, sf):
        return patterns_out(miner.mine_cohesive(seq_of(spark, sf, table), min_sup, Fraction(num, den), m, **switches), keyed)


ALL5 = (2, 3, 4, 5)
_mine("mine_events_m5", "events_type", 1, 11, 20, 5, sql.mine_sql("events_type", ALL5, 1, 11, 20))
_mine("mine_noprune_events", "events_type", 1, 11, 20, 5, sql.mine_sql("events_type", ALL5, 1, 11, 20), prune=False)
_mine("mine_events_support_desc", "events_type", 1, 11, 20, 5, sql.mine_sql("events_type", ALL5, 1, 11, 20), item_order="support_desc", early_stop=False)
_mine("mine_events_lexical", "events_type", 1, 11, 20, 5, sql.mine_sql("events_type", ALL5, 1, 11, 20), item_order="lexical", early_stop=False)
_mine("mine_events_branch_bound", "events_type", 1, 11, 20, 5, sql.mine_sql("events_type", ALL5, 1, 11, 20), early_stop=False)
_mine("mine_brands_m2", "lineitem_brand", 1, 7, 50, 2, sql.near_pairs_sql("lineitem_brand", 1, 7, 50))
_mine("mine_brands_m3", "lineitem_brand", 1, 33, 200, 3, f"WITH {sql.close_sql('lineitem_brand', (2, 3), 1)} SELECT {sql.PATTERN} FROM sums WHERE k * n * 200 >= s * 33")
_mine("mine_docs_m2", "documents", 20, 1, 10, 2, sql.near_pairs_sql("documents", 20, 1, 10))
_mine("mine_docs_m3", "documents_all", 40, 1, 20, 3, None)
_mine("mine_unbounded_roles", "roles", 1, 1, 4, None, sql.mine_sql("roles", (2, 3), 1, 1, 4))
_mine("mine_keyed_conversations", "conversations", 2, 1, 5, 2, sql.near_pairs_sql("conversations", 2, 1, 5, True), keyed=True)
_mine("mine_benchmark_m3", "benchmark", 3, 1, 20, 3, sql.mine_sql("benchmark", (2, 3), 3, 1, 20))
_mine("events_user_pairs", "events_user", 1, 3, 100, 2, sql.near_pairs_sql("events_user", 1, 3, 100))


@query("mine_local_roles", sql.mine_sql("roles", (2, 3), 1, 1, 4))
def _(spark, sf):
    return patterns_out(miner.mine_local(seq_of(spark, sf, "roles"), 1, 0.25, None))


@query("top_cohesive_events", f"WITH {sql.sets_sql('events_type', (2, 3), 1)}, r AS (SELECT *, rank() OVER (ORDER BY CAST(k * n AS DOUBLE) / s DESC) AS place FROM sums) SELECT {sql.PATTERN} FROM r WHERE place <= 5")
def _(spark, sf):
    return patterns_out(miner.top_cohesive(seq_of(spark, sf, "events_type"), 5, 1, 0.01, 3))


@query("search_statistics")
def _(spark, sf):
    _, stats = miner.mine_cohesive(seq_of(spark, sf, "benchmark"), 3, 0.1, 4, stats=True)
    return stats.drop("seconds")


# --- the other measures


def _window_events() -> str:
    return f"WITH {sql.window_pairs_sql('events_type', WINDOW, 1)} SELECT items, CAST(value AS BIGINT) AS value FROM found"


@query("window_freq_pairs", _window_events())
def _(spark, sf):
    seq, cand = _events(spark, sf, 2)
    return measures.window_freq(seq, cand, 2, WINDOW).select(joined("x").alias("items"), F.col("value").cast("long").alias("value"))


_GREEDY = f"""WITH RECURSIVE {sql.sets_sql("roles", (2,), 1)}, g AS (SELECT cid, s, e FROM m2 WHERE e - s + 1 <= {WINDOW}),
go AS (SELECT cid, min(e) AS e, 1 AS n FROM g GROUP BY cid UNION ALL SELECT go.cid, (SELECT min(g.e) FROM g WHERE g.cid = go.cid AND g.s > go.e) AS e, go.n + 1 FROM go WHERE EXISTS (SELECT 1 FROM g WHERE g.cid = go.cid AND g.s > go.e))
SELECT array_to_string(xs, '|') AS items, CAST(max(go.n) AS BIGINT) AS value FROM go JOIN c2 USING (cid) GROUP BY xs"""


@query("disjoint_freq_pairs", _GREEDY)
def _(spark, sf):
    seq = seq_of(spark, sf, "roles")
    return measures.disjoint_measures(seq, pairs_of(seq), 2, WINDOW).select(joined("x").alias("items"), F.col("disjoint").alias("value"))


_WEIGHTED = f"""WITH RECURSIVE {sql.sets_sql("roles", (2,), 1)},
g AS MATERIALIZED (SELECT cid, s, e, row_number() OVER (PARTITION BY cid ORDER BY e) AS i FROM m2 WHERE e - s + 1 <= {WINDOW}),
h AS MATERIALIZED (SELECT a.cid, a.i, a.e - a.s + 1 AS len, count(b.e) AS p FROM g a LEFT JOIN g b ON b.cid = a.cid AND b.e < a.s GROUP BY a.cid, a.i, a.e, a.s),
go AS (SELECT cid, i, [CAST(1 AS DOUBLE) / len] AS best FROM h WHERE i = 1
  UNION ALL SELECT go.cid, h.i, list_append(go.best, greatest(go.best[go.i], coalesce(go.best[h.p], 0) + CAST(1 AS DOUBLE) / h.len)) FROM go JOIN h ON h.cid = go.cid AND h.i = go.i + 1)
SELECT array_to_string(xs, '|') AS items, round(max(best[i]), 6) AS value FROM go JOIN c2 USING (cid) GROUP BY xs"""


@query("weighted_freq_pairs", _WEIGHTED)
def _(spark, sf):
    seq = seq_of(spark, sf, "roles")
    return measures.disjoint_measures(seq, pairs_of(seq), 2, WINDOW).select(joined("x").alias("items"), F.round("weighted", 6).alias("value"))


@query("coverage_interest_events", f"WITH {sql.sets_sql('events_type', (2, 3), 1)}, l AS (SELECT count(*) AS l FROM seq) SELECT items, round(CAST(n AS DOUBLE) / l * (CAST(k * n AS DOUBLE) / s), 6) AS value, n AS sup_sum FROM sums, l WHERE CAST(n AS DOUBLE) / l * (CAST(k * n AS DOUBLE) / s) >= 0.1")
def _(spark, sf):
    return base_out(baselines.mine_coverage_interest(seq_of(spark, sf, "events_type"), 0.1, 3))


_GRAPH = f"""WITH {sql.sets_sql("roles", (2, 3), 1)},
e AS (SELECT 2 AS k, cid, slot, t FROM o2 UNION ALL SELECT 3, cid, slot, t FROM o3),
d AS (SELECT a.k, a.cid, a.t, b.slot, min(abs(a.t - b.t)) AS d FROM e a JOIN e b ON a.k = b.k AND a.cid = b.cid AND a.slot <> b.slot GROUP BY a.k, a.cid, a.t, b.slot),
g AS (SELECT k, cid, count(DISTINCT t) AS n, sum(d) AS d FROM d GROUP BY k, cid), c AS (SELECT 2 AS k, cid, xs FROM c2 UNION ALL SELECT 3, cid, xs FROM c3)
SELECT array_to_string(xs, '|') AS items, round(CAST(n * (k - 1) AS DOUBLE) / d, 6) AS value, n AS sup_sum FROM g JOIN c USING (k, cid)"""


@query("graph_cohesion_events", _GRAPH.replace(sql.sets_sql("roles", (2, 3), 1), sql.sets_sql("events_type", (2, 3), 1)))
def _(spark, sf):
    return base_out(baselines.mine_graph_cohesion(seq_of(spark, sf, "events_type"), 0.0, 3))


@query("graph_cohesion_roles", _GRAPH)
def _(spark, sf):
    return base_out(baselines.mine_graph_cohesion(seq_of(spark, sf, "roles"), 0.0, 3))


def _base(name: str, table: str, method: str, min_freq: float, m: int, oracle: str | None = None):
    @query(name, oracle)
    def _(spark, sf):
        return base_out(baselines.mine_windows(seq_of(spark, sf, table), method, WINDOW, min_freq, m))


_base("mine_window_freq", "documents", "window_freq", 300, 2, f"WITH {sql.window_pairs_sql('documents', WINDOW, 300)} SELECT items, value, sup_sum FROM found")
_base("mine_disjoint_freq", "documents_all", "disjoint_freq", 30, 3)
_base("mine_weighted_freq", "documents_all", "weighted_freq", 8, 3)


@query("fp_growth_cross_check", f"WITH {sql.window_pairs_sql('orders_priority', 4, 1)} SELECT items, CAST(value AS BIGINT) AS value FROM found")
def _(spark, sf):
    return baselines.fp_growth_windows(seq_of(spark, sf, "orders_priority"), 4, 1, 2).select(joined().alias("items"), F.col("value").cast("long").alias("value"))


# --- comparison of rankings on the benchmark passages: pairs, and larger sets for the size profile

MIN_SUP, COH, COH_SQL = 2, Fraction(1, 50), (1, 50)
#: The comparison of all methods on sets of up to 5 items: thresholds by method.
FIVE = {"cohesive": Fraction(1, 20), "window_freq": 12, "disjoint_freq": 2, "weighted_freq": 0.25}
_kept: dict = {}


def ranked_methods(spark: SparkSession, sf: str, m: int = 5) -> DataFrame:
    """(method, rank, items, size, value, sup_sum) of the cohesive sets and of each method they are compared with, on the
    passages; made once for each application and folder."""
    key = (spark.sparkContext.applicationId, sf, m)
    if key not in _kept:
        seq = cut(seq_of(spark, sf, "benchmark"))
        lists = [compare.rank_patterns(compare.as_base(miner.mine_cohesive(seq, MIN_SUP, FIVE["cohesive"], m)), sup_sum=True)]
        lists += [compare.rank_patterns(baselines.mine_windows(seq, method, WINDOW, FIVE[method], m)) for method in baselines.METHODS]
        every = [ranked.select("method", "rank", joined().alias("items"), "size", "value", "sup_sum") for ranked in lists]
        _kept[key] = written(reduce(DataFrame.unionByName, every), "ranked")
    return _kept[key]


def _both(spark, sf):
    """Our ranked list and the others', with items as arrays."""
    every = ranked_methods(spark, sf).withColumn("items", F.split("items", r"\|"))
    return every.where(F.col("method") == "cohesive"), every.where(F.col("method") != "cohesive")


@query("top5_methods")
def _(spark, sf):
    """The first five of each method."""
    return ranked_methods(spark, sf).where(F.col("rank") <= 5).select("method", F.col("rank").cast("long").alias("rank"), "items", F.round("value", 6).alias("value"))


@query("overlap_methods")
def _(spark, sf):
    """Sets that the first k of ours share with the first k of each other method."""
    ours, theirs = _both(spark, sf)
    return compare.overlap(ours, theirs, (100, 500, 2500)).select(F.col("k").cast("long").alias("k"), "method", "common", F.round("share", 9).alias("share"))


@query("rank_lookup_methods")
def _(spark, sf):
    """The ranks of each method's first ten in every other method (null: not in its list)."""
    every = ranked_methods(spark, sf)
    top, names = every.where(F.col("rank") <= 10), every.select(F.col("method").alias("other")).distinct()
    asked = top.select("method", "rank", "items").crossJoin(F.broadcast(names)).where(F.col("method") != F.col("other"))  # 40 sets by 4 methods
    found = every.select(F.col("method").alias("other"), "items", F.col("rank").alias("there"))
    return asked.join(found, ["other", "items"], "left").select("method", "rank", "items", "other", "there")


@query("missed_by_methods")
def _(spark, sf):
    """Our first 100 that are not among the first 3000 of any other method."""
    ours, theirs = _both(spark, sf)
    return compare.missed_by(ours, theirs, 100, 3000).select(joined().alias("items"), F.col("rank").cast("long").alias("rank"))


@query("size_profile")
def _(spark, sf):
    return compare.size_profile(ranked_methods(spark, sf).select("method", "size", "rank"), (100, 500))


@query("text_settings")
def _(spark, sf):
    """Cohesive sets of the passages at each setting of one threshold, the others at their lowest.

    Whether a set is cohesive does not depend on the other thresholds, so that one search answers for all.
    """
    seq = cut(seq_of(spark, sf, "benchmark"))
    found = miner.mine_cohesive(seq, MIN_SUP, FIVE["cohesive"], 5)
    sup = support.item_support(seq)
    rarest = found.select("seq_id", "items", "size", "cohesion", F.explode("items").alias("item")).join(sup, ["seq_id", "item"]).groupBy("items", "size", "cohesion").agg(F.min("sup").alias("least"))
    met = [F.when(F.col("cohesion") >= float(Fraction(c)) * (1 - 1e-12), F.struct(F.lit("min_coh").alias("setting"), F.lit(c).alias("at"))) for c in ("1/2", "1/5", "1/10", "1/20")]
    met += [F.when(F.col("least") >= n, F.struct(F.lit("min_sup").alias("setting"), F.lit(str(n)).alias("at"))) for n in (8, 5, 4, 3, 2)]
    met += [F.when(F.col("size") <= m, F.struct(F.lit("max_size").alias("setting"), F.lit(str(m)).alias("at"))) for m in (2, 3, 4, 5)]
    each = rarest.select(F.explode(F.array_compact(F.array(*met))).alias("m"))
    return each.groupBy("m.setting", "m.at").agg(F.count(F.lit(1)).alias("patterns"))


def _ours(spark, sf, m: int = 2, c=COH, min_sup: int = MIN_SUP) -> DataFrame:
    found = miner.mine_cohesive(seq_of(spark, sf, "benchmark"), min_sup, c, m)
    return compare.rank_patterns(compare.as_base(found), sup_sum=True)


def _theirs(spark, sf, method: str, m: int = 2, min_freq: float = 4) -> DataFrame:
    return compare.rank_patterns(baselines.mine_windows(seq_of(spark, sf, "benchmark"), method, WINDOW, min_freq, m))


_OURS = f"{sql.sets_sql('benchmark', (2,), MIN_SUP)}, ours AS (SELECT items, n AS sup_sum, CAST(k * n AS DOUBLE) / s AS value, row_number() OVER (ORDER BY CAST(k * n AS DOUBLE) / s DESC, n DESC, items) AS rank FROM sums WHERE k * n * {COH_SQL[1]} >= s * {COH_SQL[0]})"
_WINDOW = sql.window_pairs_sql("benchmark", WINDOW, 4).replace("seq AS", "seq2 AS").replace("FROM seq", "FROM seq2").replace("FROM seq22", "FROM seq2")
_THEIRS = f"{_WINDOW}, theirs AS (SELECT items, value, row_number() OVER (ORDER BY value DESC, items) AS rank FROM found)"


@query("rank_patterns", f"WITH {_OURS} SELECT items, round(value, 9) AS value, sup_sum, rank FROM ours")
def _(spark, sf):
    return _ours(spark, sf).select(joined().alias("items"), F.round("value", 9).alias("value"), "sup_sum", F.col("rank").cast("long").alias("rank"))


@query("overlap_topk", f"WITH {_OURS}, {_THEIRS}, k AS (SELECT unnest([10, 50, 100]) AS k) SELECT CAST(k AS BIGINT) AS k, count(t.items) AS common, round(count(t.items) / CAST(k AS DOUBLE), 9) AS share FROM k LEFT JOIN (SELECT o.items, greatest(o.rank, t.rank) AS at FROM ours o JOIN theirs t USING (items)) t ON t.at <= k GROUP BY k")
def _(spark, sf):
    out = compare.overlap(_ours(spark, sf), _theirs(spark, sf, "window_freq"), (10, 50, 100))
    return out.select(F.col("k").cast("long").alias("k"), "common", F.round("share", 9).alias("share"))


@query("rank_lookup", f"WITH {_OURS}, {_THEIRS} SELECT o.items, t.rank AS rank, t.value AS value FROM ours o LEFT JOIN theirs t USING (items) WHERE o.rank <= 20")
def _(spark, sf):
    top = compare.top_k(_ours(spark, sf), 20)
    return compare.rank_lookup(_theirs(spark, sf, "window_freq"), top).select(joined().alias("items"), F.col("rank").cast("long").alias("rank"), "value")


@query("missed_by", f"WITH {_OURS}, {_THEIRS} SELECT items, rank FROM ours WHERE rank <= 50 AND items NOT IN (SELECT items FROM theirs WHERE rank <= 30)")
def _(spark, sf):
    return compare.missed_by(_ours(spark, sf), _theirs(spark, sf, "window_freq"), 50, 30).select(joined().alias("items"), F.col("rank").cast("long").alias("rank"))


def _top5(name: str, make):
    @query(name)
    def _(spark, sf):
        return make(spark, sf).select("rank", joined().alias("items"), F.col("size"), F.round("value", 6).alias("value"))


_top5("top5_cohesive", lambda spark, sf: compare.rank_patterns(compare.as_base(miner.top_cohesive(seq_of(spark, sf, "documents_all"), 5, 8, Fraction(3, 10), 5)), sup_sum=True, top=5))
_top5("top5_window_freq", lambda spark, sf: compare.rank_patterns(baselines.mine_windows(seq_of(spark, sf, "documents_all"), "window_freq", WINDOW, 1000, 5, top=5), top=5))
_top5("top5_disjoint_freq", lambda spark, sf: compare.rank_patterns(baselines.mine_windows(seq_of(spark, sf, "documents_all"), "disjoint_freq", WINDOW, 100, 5, top=5), top=5))
_top5("top5_weighted_freq", lambda spark, sf: compare.rank_patterns(baselines.mine_windows(seq_of(spark, sf, "documents_all"), "weighted_freq", WINDOW, 25, 5, top=5), top=5))


_EXPLAIN = f"WITH {sql.sets_sql('roles', (2,), 1)} SELECT seq.item, count(*) AS sup, min(w) AS w_min, round(avg(w), 9) AS w_mean, max(w) AS w_max FROM w2 JOIN c2 USING (cid) JOIN seq USING (t) WHERE xs = ['assistant', 'user'] GROUP BY seq.item"


@query("explain_pattern", _EXPLAIN)
def _(spark, sf):
    return compare.explain_pattern(seq_of(spark, sf, "roles"), ["assistant", "user"]).select("item", "sup", "w_min", F.round("w_mean", 9).alias("w_mean"), "w_max")


# --- sweeps of the thresholds


def _sweep(name: str, values, mine, oracle: str | None = None):
    @query(name, oracle)
    def _(spark, sf):
        out = None
        for v in values:
            n = mine(spark, sf, v).agg(F.count(F.lit(1)).alias("patterns")).select(F.lit(str(v)).alias("at"), "patterns")
            out = n if out is None else out.unionByName(n)
        return out


def _count_sql(cases: list[tuple[str, str]]) -> str:
    return " UNION ALL ".join(f"SELECT '{v}' AS \"at\", count(*) AS patterns FROM ({q})" for v, q in cases)


_sweep("sweep_min_coh", ("0.66", "0.6", "0.55", "0.53", "0.5"), lambda spark, sf, v: miner.mine_cohesive(seq_of(spark, sf, "events_type"), 1, Fraction(v), 5), _count_sql([(v, sql.mine_sql("events_type", ALL5, 1, Fraction(v).numerator, Fraction(v).denominator)) for v in ("0.66", "0.6", "0.55", "0.53", "0.5")]))
_sweep("sweep_min_sup", (8, 5, 4, 3), lambda spark, sf, v: miner.mine_cohesive(seq_of(spark, sf, "benchmark"), v, Fraction(1, 20), 2), _count_sql([(str(v), sql.mine_sql("benchmark", (2,), v, 1, 20)) for v in (8, 5, 4, 3)]))
_sweep("sweep_max_size", (2, 3, 4, 5, None), lambda spark, sf, v: miner.mine_cohesive(seq_of(spark, sf, "events_type"), 1, Fraction(11, 20), v), _count_sql([(str(v), sql.mine_sql("events_type", tuple(range(2, (v or 5) + 1)), 1, 11, 20)) for v in (2, 3, 4, 5, None)]))


@query("planted_patterns", sql.near_pairs_sql("documents", 8, 9, 10))
def _(spark, sf):
    """Pairs of words that always occur together, however often: copied and planted passages."""
    return patterns_out(miner.mine_cohesive(seq_of(spark, sf, "documents"), 8, Fraction(9, 10), 2))


@query("spurious_pairs", f"WITH {sql.window_pairs_sql('lineitem_brand', WINDOW, 1)} SELECT items, CAST(value AS BIGINT) AS value FROM found")
def _(spark, sf):
    """Frequent but unrelated items (brands of independent lines) by windows that hold both; their cohesion is low."""
    seq = seq_of(spark, sf, "lineitem_brand")
    return measures.window_freq(seq, pairs_of(seq), 2, WINDOW).select(joined("x").alias("items"), F.col("value").cast("long").alias("value"))


#: Worked examples: sequence, itemset, cohesion as a fraction.
GOLDEN = [
    ("abcxacbybac", "ab", 6, 7),
    ("abcxacbybac", "ac", 6, 7),
    ("abcxacbybac", "bc", 6, 7),
    ("abcxacbybac", "abc", 1, 1),
    ("axbcdayb", "ab", 2, 3),
    ("axbcdayb", "cd", 1, 1),
    ("axyzbcd", "ab", 2, 5),
    ("axyzbcd", "cd", 1, 1),
]


#: Worked examples of the other measures: sequence, itemset, measure, window length, value as a fraction.
GOLDEN_MEASURES = [
    ("axbcdayb", "ab", "window_freq", 3, 2, 1),
    ("axbcdayb", "cd", "window_freq", 3, 2, 1),
    ("axyzbcd", "ab", "disjoint_freq", 5, 1, 1),
    ("axyzbcd", "cd", "disjoint_freq", 5, 1, 1),
    ("axbcdayb", "ab", "disjoint_freq", 4, 2, 1),
    ("axbcdayb", "ab", "weighted_freq", 4, 2, 3),
    ("axbcdayb", "cd", "weighted_freq", 4, 1, 2),
    ("axyzbcd", "ab", "weighted_freq", 5, 1, 5),
    ("abcd", "ab", "graph_cohesion", 0, 1, 1),
    ("abcd", "abc", "graph_cohesion", 0, 3, 4),
    ("abcd", "abcd", "graph_cohesion", 0, 3, 5),
    ("acb", "ab", "bound", 3, 1, 1),
    ("abcxacbybac", "ab", "bound", 3, 27, 23),
]
#: The widths of abc at its ten occurrences.
GOLDEN_WIDTHS = ("aabccccacb", "abc", (4, 3, 3, 3, 4, 5, 4, 3, 3, 3))


#: The same measures of user and assistant in each conversation: measure and window length (of the bound: the largest size).
GOLDEN_ROLES = [("window_freq", 3), ("disjoint_freq", 4), ("weighted_freq", 4), ("graph_cohesion", 0), ("bound", 3)]
_ROLE_MEASURES = """WITH RECURSIVE ev AS (SELECT coalesce(CAST(conv_id AS VARCHAR), '') AS seq_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS t, role FROM conversations WHERE role IS NOT NULL),
ends AS (SELECT seq_id, min(t) AS a, max(t) AS z FROM ev GROUP BY seq_id), x AS (SELECT * FROM ev WHERE role IN ('assistant', 'user')),
v AS MATERIALIZED (SELECT seq_id, s, e FROM (SELECT seq_id, t AS s, lead(t) OVER o AS e, role, lead(role) OVER o AS next FROM x WINDOW o AS (PARTITION BY seq_id ORDER BY t)) WHERE next <> role),
g AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY seq_id ORDER BY e) AS i FROM v WHERE e - s + 1 <= 4),
slide AS (SELECT DISTINCT seq_id, f FROM (SELECT seq_id, unnest(generate_series(e - 2, s)) AS f FROM v) JOIN ends USING (seq_id) WHERE f BETWEEN a AND z - 2),
greedy AS (SELECT seq_id, min(e) AS e, 1 AS n FROM g GROUP BY seq_id UNION ALL SELECT q.seq_id, (SELECT min(g.e) FROM g WHERE g.seq_id = q.seq_id AND g.s > q.e) AS e, q.n + 1 FROM greedy q WHERE EXISTS (SELECT 1 FROM g WHERE g.seq_id = q.seq_id AND g.s > q.e)),
h AS MATERIALIZED (SELECT a.seq_id, a.i, a.e - a.s + 1 AS len, count(b.e) AS p FROM g a LEFT JOIN g b ON b.seq_id = a.seq_id AND b.e < a.s GROUP BY a.seq_id, a.i, a.e, a.s),
heavy AS (SELECT seq_id, i, [CAST(1 AS DOUBLE) / len] AS best FROM h WHERE i = 1
  UNION ALL SELECT q.seq_id, h.i, list_append(q.best, greatest(q.best[q.i], coalesce(q.best[h.p], 0) + CAST(1 AS DOUBLE) / h.len)) FROM heavy q JOIN h ON h.seq_id = q.seq_id AND h.i = q.i + 1),
near AS (SELECT a.seq_id, a.t, min(abs(a.t - b.t)) AS d FROM x a JOIN x b ON a.seq_id = b.seq_id AND a.role <> b.role GROUP BY a.seq_id, a.t),
more AS (SELECT seq_id, max(n) AS more FROM (SELECT seq_id, role, count(*) AS n FROM ev WHERE role NOT IN ('assistant', 'user') GROUP BY seq_id, role) GROUP BY seq_id),
found AS (SELECT seq_id, 'window_freq' AS measure, CAST(count(*) AS DOUBLE) AS value FROM slide GROUP BY seq_id
  UNION ALL SELECT seq_id, 'disjoint_freq', CAST(max(n) AS DOUBLE) FROM greedy GROUP BY seq_id
  UNION ALL SELECT seq_id, 'weighted_freq', max(best[i]) FROM heavy GROUP BY seq_id
  UNION ALL SELECT seq_id, 'graph_cohesion', CAST(count(*) AS DOUBLE) / CAST(sum(d) AS DOUBLE) FROM near GROUP BY seq_id
  UNION ALL SELECT seq_id, 'bound', CAST(3 * (count(*) + max(more)) AS DOUBLE) / CAST(sum(d + 1) + 3 * max(more) AS DOUBLE) FROM near JOIN more USING (seq_id) GROUP BY seq_id)
SELECT seq_id, 'assistant|user' AS items, measure, round(value, 9) AS value FROM found"""


def measured(seq: DataFrame, cand: DataFrame, k: int, measure: str, w: int, min_sup: int = 1) -> DataFrame:
    """(seq_id, x, value) by the name of a measure; ``bound`` is that of a set with all other frequent items still to come, up to size w."""
    if measure == "graph_cohesion":
        return measures.graph_cohesion(seq, cand, k).select("seq_id", "x", "value")
    if measure != "bound":
        return baselines.evaluate(seq, cand, k, measure, w)
    each = support.item_support(seq).join(cand.select("x"), ~F.array_contains("x", F.col("item"))).where(F.col("sup") >= min_sup)
    sums = measures.cohesion(seq, cand, k).where(F.col("s").isNotNull()).join(each.groupBy("seq_id", "x").agg(F.max("sup").alias("more")), ["seq_id", "x"])
    return sums.select("seq_id", "x", (F.lit(w) * (F.col("n") + F.col("more")) / (F.col("s").cast("double") + F.lit(w) * F.col("more"))).alias("value"))


@query("golden_measures", _ROLE_MEASURES)
def _(spark, sf):
    seq = cut(sequence.to_sequence(load(spark, sf, "conversations"), "role", ["turn"], seq_id="conv_id"))
    cand, out = spark.createDataFrame([(["assistant", "user"],)], "x array<string>"), None
    for measure, w in GOLDEN_ROLES:
        own = measured(seq, cand, 2, measure, w).select("seq_id", joined("x").alias("items"), F.lit(measure).alias("measure"), F.round(F.col("value").cast("double"), 9).alias("value"))
        out = own if out is None else out.unionByName(own)
    return out


#: Widths of user and assistant at each of their occurrences, conversation by conversation, from all intervals between turns.
_TURNS = """e AS (SELECT CAST(conv_id AS VARCHAR) AS seq_id, turn AS t, role FROM conversations WHERE role IN ('assistant', 'user')),
v AS (SELECT a.seq_id, least(a.t, b.t) AS s, greatest(a.t, b.t) AS e FROM e a JOIN e b ON a.seq_id = b.seq_id AND a.role < b.role),
g AS (SELECT e.seq_id, e.t, min(greatest(v.e, e.t) - least(v.s, e.t) + 1) AS w FROM e JOIN v USING (seq_id) GROUP BY e.seq_id, e.t)"""


def _turns(spark, sf):
    """The roles of each conversation by turn, and the set of user and assistant."""
    seq = load(spark, sf, "conversations").where(F.col("role").isNotNull()).select(F.col("conv_id").cast("string").alias("seq_id"), F.col("turn").cast("long").alias("t"), F.col("role").alias("item"))
    return seq, spark.createDataFrame([(["assistant", "user"],)], "x array<string>")


@query("golden_widths", f"WITH {_TURNS} SELECT seq_id, CAST(t AS BIGINT) AS t, CAST(w AS BIGINT) AS w FROM g")
def _(spark, sf):
    seq, cand = _turns(spark, sf)
    return windows.min_occurrences(seq, cand, 2).where(F.col("w").isNotNull()).select("seq_id", "t", "w")


@query("golden_examples", f"WITH {_TURNS} SELECT seq_id, 'assistant|user' AS items, round(CAST(2 * count(*) AS DOUBLE) / CAST(sum(w) AS DOUBLE), 9) AS cohesion FROM g GROUP BY seq_id")
def _(spark, sf):
    seq, cand = _turns(spark, sf)
    found = measures.cohesion(seq, cand, 2).where(F.col("s").isNotNull())
    return found.select("seq_id", joined("x").alias("items"), F.round("cohesion", 9).alias("cohesion"))


# --- queries on English documents, over all documents


def _every(name: str, make, oracle: str | None = None):
    """The query ``name`` over all documents; the SQL is that of ``name`` over the other sequence."""
    query(f"{name}_all", oracle or SQL[name].replace(sql.sequence_sql("documents"), sql.sequence_sql("documents_all")))(make)


def _every_frequent(spark, sf, min_sup: int):
    seq = seq_of(spark, sf, "documents_all")
    freq = support.frequent_items(seq, min_sup)
    return support.restrict(seq, freq), freq


def _every_postings(spark, sf):
    seq, freq = _every_frequent(spark, sf, 100)
    return support.postings(seq).join(freq, ["seq_id", "rank"]).select("item", F.concat_ws(",", F.transform("ts", lambda t: t.cast("string"))).alias("ts"))


def _every_restricted(spark, sf):
    seq, freq = _every_frequent(spark, sf, 50)
    return seq.join(freq, ["seq_id", "rank"]).select("t", "item")


_every("tokens", lambda spark, sf: textprep.every_token(load(spark, sf, "documents"), stops=False).select("doc", "token", F.col("pos").cast("long").alias("pos")), sql._every_token(False))
_every("stop_words_removed", lambda spark, sf: textprep.every_token(load(spark, sf, "documents")).groupBy("doc").agg(F.count(F.lit(1)).alias("n")), f"SELECT doc, count(*) AS n FROM ({sql._every_token()}) GROUP BY doc")
_every("corpus_stats", lambda spark, sf: sequence.sequence_stats(seq_of(spark, sf, "documents_all")).select("length", "alphabet"))
_every("item_support", lambda spark, sf: support.item_support(seq_of(spark, sf, "documents_all")).select("item", "sup"))
_every("frequent_items", lambda spark, sf: support.frequent_items(seq_of(spark, sf, "documents_all"), 20).select("item", "sup", F.col("rank").cast("long").alias("rank")))
_every("restricted_sequence", _every_restricted)
_every("postings", _every_postings)
_every("mine_docs_m2", lambda spark, sf: patterns_out(miner.mine_cohesive(seq_of(spark, sf, "documents_all"), 20, Fraction(1, 10), 2)))
_every("mine_window_freq", lambda spark, sf: base_out(baselines.mine_windows(seq_of(spark, sf, "documents_all"), "window_freq", WINDOW, 300, 2)))
_every("planted_patterns", lambda spark, sf: patterns_out(miner.mine_cohesive(seq_of(spark, sf, "documents_all"), 8, Fraction(9, 10), 2)), sql.near_pairs_sql("documents_all", 8, 9, 10))


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    return patterns_out(miner.mine_cohesive(seq_of(spark, sf, "events_type"), 1, Fraction(1, 2), 5))


__all__ = ["Q", "SQL", "bounds", "flagship", "seq_of"]
