"""SQL for the driver's comparison: the same results by other forms than the engine's.

Minimal occurrences are the least extension of a minimal window to the stamp; sliding windows are enumerated;
nearest positions are found pairwise. Sequences come from the tables in the same total orders.
"""

from __future__ import annotations

from ..operators.textprep import LANGUAGES, stop_words

TOKENS = r"regexp_extract_all(lower({0}), '\p{{L}}+')"


def _tokens(table: str, key: str, text: str, where: str = "TRUE") -> str:
    words = TOKENS.format(text)
    return f"SELECT {key} AS doc, unnest({words}) AS token, generate_subscripts({words}, 1) - 1 AS pos FROM {table} WHERE {where}"


def _stops() -> str:
    return "(" + ", ".join(f"'{w}'" for w in stop_words()) + ")"


def _every_token(stops: bool = True) -> str:
    """(doc, token, pos) of all documents, without the stop words of each one's lang."""
    listed = ", ".join(f"('{code}', '{w}')" for code, name in LANGUAGES.items() for w in stop_words(name))
    every = _tokens("documents", "doc_id", "text")
    return f"SELECT doc, token, pos FROM ({every}) JOIN documents d ON d.doc_id = doc WHERE NOT coalesce((d.lang, token) IN ({listed}), FALSE)" if stops else every


def sequence_sql(name: str) -> str:
    """(seq_id, t, item) of a named sequence."""

    def ranked(order: str, item: str, source: str) -> str:
        return f"SELECT '' AS seq_id, row_number() OVER (ORDER BY {order}) AS t, {item} AS item FROM {source} WHERE {item} IS NOT NULL"

    if name == "events_type":
        return ranked("ts, event_id", "event_type", "events")
    if name == "events_user":
        return ranked("ts, event_id", "CAST(user_id AS VARCHAR)", "events")
    if name == "events_type_k":
        return ranked("ts, event_id", "concat_ws('-', event_type, json_extract_string(props, '$.k'))", "events")
    if name == "lineitem_brand":
        return ranked("l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey", "p_brand", "lineitem JOIN part ON l_partkey = p_partkey")
    if name == "orders_priority":
        return ranked("o_orderdate, o_orderkey", "o_orderpriority", "orders")
    if name == "roles":
        return ranked("conv_id, turn", "role", "conversations")
    if name == "embedding_label":
        return ranked("vec_id", "CAST(label AS VARCHAR)", "embeddings")
    if name == "benchmark":
        return ranked("doc, pos", "token", f"({_tokens('benchmark', 'item_id', 'text')})")
    if name == "documents":
        return ranked("doc, pos", "token", f"({_tokens('documents', 'doc_id', 'text', "lang = 'en'")}) WHERE token NOT IN {_stops()} AND TRUE").replace(" AND TRUE WHERE token IS NOT NULL", "")
    if name == "documents_all":
        return ranked("doc, pos", "token", f"({_every_token()})")
    if name == "conversations":
        words = TOKENS.format("text")
        inner = f"SELECT conv_id, turn, unnest({words}) AS token, generate_subscripts({words}, 1) AS pos FROM conversations"
        return f"SELECT CAST(conv_id AS VARCHAR) AS seq_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, pos) AS t, token AS item FROM ({inner})"
    raise KeyError(name)


def sets_sql(name: str, sizes: tuple[int, ...], min_sup: int) -> str:
    """CTEs: seq, freq, and for each size k: c (cid, x, n), o (occurrences), m (minimal windows), w (widths), s (sums)."""
    parts = [f"seq AS ({sequence_sql(name)})", f"freq AS (SELECT seq_id, item, count(*) AS sup FROM seq GROUP BY seq_id, item HAVING count(*) >= {min_sup})"]
    for k in sizes:
        a = [f"a{i}" for i in range(k)]
        joins = "freq a0 " + " ".join(f"JOIN freq {a[i]} ON {a[i]}.seq_id = a0.seq_id AND {a[i]}.item > {a[i - 1]}.item" for i in range(1, k))
        items = ", ".join(f"{v}.item" for v in a)
        last = [f"last_value(CASE WHEN slot = {i + 1} THEN t END IGNORE NULLS) OVER w AS p{i}" for i in range(k)]
        every = " AND ".join(f"p{i} IS NOT NULL" for i in range(k))
        least = f"least({', '.join(f'p{i}' for i in range(k))})"
        parts += [
            f"c{k} AS (SELECT row_number() OVER (ORDER BY a0.seq_id, {items}) AS cid, a0.seq_id AS seq_id, list_value({items}) AS xs, {' + '.join(f'{v}.sup' for v in a)} AS n FROM {joins})",
            f"o{k} AS (SELECT e.cid, e.slot, seq.t FROM (SELECT cid, seq_id, unnest(xs) AS item, generate_subscripts(xs, 1) AS slot FROM c{k}) e JOIN seq ON seq.item = e.item AND seq.seq_id = e.seq_id)",
            f"p{k} AS (SELECT cid, t, {', '.join(last)} FROM o{k} WINDOW w AS (PARTITION BY cid ORDER BY t ROWS UNBOUNDED PRECEDING))",
            f"q{k} AS (SELECT cid, t AS e, {least} AS s FROM p{k} WHERE {every})",
            f"m{k} AS (SELECT cid, s, e FROM (SELECT *, lag(s) OVER (PARTITION BY cid ORDER BY e) AS was FROM q{k}) WHERE was IS NULL OR s > was)",
            f"w{k} AS (SELECT o.cid, o.t, min(greatest(m.e, o.t) - least(m.s, o.t) + 1) AS w FROM o{k} o JOIN m{k} m ON o.cid = m.cid GROUP BY o.cid, o.t)",
            f"s{k} AS (SELECT c.seq_id, array_to_string(c.xs, '|') AS items, c.xs, {k} AS k, g.n, g.s FROM (SELECT cid, count(*) AS n, CAST(sum(w) AS BIGINT) AS s FROM w{k} GROUP BY cid) g JOIN c{k} c USING (cid))",
        ]
    every = " UNION ALL ".join(f"SELECT seq_id, items, k, n, s FROM s{k}" for k in sizes)
    return ", ".join([*parts, f"sums AS ({every})"])


PATTERN = "items, CAST(k AS BIGINT) AS size, n AS n_occ, s AS sum_w, round(CAST(k * n AS DOUBLE) / s, 9) AS cohesion"


def mine_sql(name: str, sizes: tuple[int, ...], min_sup: int, num: int, den: int, keyed: bool = False) -> str:
    """All sets of the sizes with cohesion num / den or more."""
    return f"WITH {sets_sql(name, sizes, min_sup)} SELECT {'seq_id, ' if keyed else ''}{PATTERN} FROM sums WHERE k * n * {den} >= s * {num}"


def close_sql(name: str, sizes: tuple[int, ...], min_sup: int, where: str = "TRUE") -> str:
    """CTEs seq, freq and sums like those of ``sets_sql``, by the last and next stamps of the items around each occurrence."""
    parts = [f"seq AS ({sequence_sql(name)})", f"freq AS (SELECT seq_id, item, count(*) AS sup FROM seq GROUP BY seq_id, item HAVING count(*) >= {min_sup})"]
    for k in sizes:
        a = [f"a{i}" for i in range(k)]
        joins = "freq a0 " + " ".join(f"JOIN freq {a[i]} ON {a[i]}.seq_id = a0.seq_id AND {a[i]}.item > {a[i - 1]}.item" for i in range(1, k))
        items = ", ".join(f"{v}.item" for v in a)
        around = ", ".join(f"max(CASE WHEN slot = {i + 1} THEN t END) OVER up AS p{i}, min(CASE WHEN slot = {i + 1} THEN t END) OVER down AS n{i}" for i in range(k))
        far = 1 << 40
        widths = ", ".join("greatest(t, " + ", ".join(f"CASE WHEN p{i} >= {s} THEN t ELSE coalesce(n{i}, {far}) END" for i in range(k)) + f") - {s} + 1" for s in ("t", *(f"p{i}" for i in range(k))))
        parts += [
            f"c{k} AS (SELECT row_number() OVER (ORDER BY a0.seq_id, {items}) AS cid, a0.seq_id AS seq_id, list_value({items}) AS xs FROM {joins})",
            f"o{k} AS (SELECT e.cid, e.slot, seq.t FROM (SELECT cid, seq_id, unnest(xs) AS item, generate_subscripts(xs, 1) AS slot FROM c{k}) e JOIN seq ON seq.item = e.item AND seq.seq_id = e.seq_id)",
            f"p{k} AS (SELECT cid, t, {around} FROM o{k} WINDOW up AS (PARTITION BY cid ORDER BY t ROWS UNBOUNDED PRECEDING), down AS (PARTITION BY cid ORDER BY t DESC ROWS UNBOUNDED PRECEDING))",
            f"s{k} AS (SELECT c.seq_id, array_to_string(c.xs, '|') AS items, {k} AS k, g.n, g.s FROM (SELECT cid, count(*) AS n, CAST(sum(least({widths})) AS BIGINT) AS s FROM p{k} GROUP BY cid) g JOIN c{k} c USING (cid))",
        ]
    every = " UNION ALL ".join(f"SELECT seq_id, items, k, n, s FROM s{k}" for k in sizes)
    return ", ".join([*parts, f"sums AS ({every})"])


def near_pairs_sql(name: str, min_sup: int, num: int, den: int, keyed: bool = False) -> str:
    """Cohesive pairs of a large alphabet: those that meet within 2 den / num stamps often enough are summed exactly."""
    r = -(-2 * den // num) + 1
    if keyed:
        # one sequence after another, so far apart that no two meet, and items told apart by their sequences
        far = 10 * r
        seq = f"""base AS ({sequence_sql(name)}), lengths AS (SELECT seq_id, max(t) + {far} AS l FROM base GROUP BY seq_id),
starts AS (SELECT seq_id, coalesce(sum(l) OVER (ORDER BY seq_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS a FROM lengths),
seq AS (SELECT CAST(t + a AS BIGINT) AS t, seq_id || '/' || item AS item FROM base JOIN starts USING (seq_id))"""
        body = near_pairs_sql(name, min_sup, num, den).split("freq AS", 1)[1]
        found = f"WITH {seq},\nfreq AS{body}"
        cut = "split_part(split_part(items, '|', 1), '/', 2) || '|' || split_part(split_part(items, '|', 2), '/', 2)"
        return f"SELECT split_part(items, '/', 1) AS seq_id, {cut} AS items, size, n_occ, sum_w, cohesion FROM ({found}) WHERE split_part(items, '/', 1) = split_part(split_part(items, '|', 2), '/', 1)"
    return f"""WITH seq AS ({sequence_sql(name)}),
freq AS (SELECT item, count(*) AS sup FROM seq GROUP BY item HAVING count(*) >= {min_sup}),
occ AS MATERIALIZED (SELECT t, item FROM seq JOIN freq USING (item)),
ahead AS MATERIALIZED (SELECT item, t, t + unnest(generate_series(1, {r})) AS u FROM occ),
met AS MATERIALIZED (SELECT a.item AS i, b.item AS j, a.t AS ti, b.t AS tj FROM ahead a JOIN occ b ON b.t = a.u WHERE a.item <> b.item),
ends AS (SELECT least(i, j) AS a, greatest(i, j) AS b, ti AS t, tj - ti + 1 AS w FROM met UNION ALL SELECT least(i, j), greatest(i, j), tj, tj - ti + 1 FROM met),
hits AS (SELECT a, b, t, min(w) AS w FROM ends GROUP BY a, b, t),
bound AS (SELECT a, b, count(*) AS h, sum(w) AS w FROM hits GROUP BY a, b),
worth AS MATERIALIZED (SELECT a, b, fa.sup + fb.sup AS n FROM bound JOIN freq fa ON fa.item = a JOIN freq fb ON fb.item = b
  WHERE (w + (fa.sup + fb.sup - h) * ({r} + 1)) * {num} <= 2 * (fa.sup + fb.sup) * {den}),
one AS (SELECT a, b, t, TRUE AS own FROM worth JOIN occ ON item = a UNION ALL SELECT a, b, t, FALSE FROM worth JOIN occ ON item = b),
around AS (SELECT a, b, t, own,
  max(CASE WHEN own THEN t END) OVER up AS pa, max(CASE WHEN NOT own THEN t END) OVER up AS pb,
  min(CASE WHEN own THEN t END) OVER down AS na, min(CASE WHEN NOT own THEN t END) OVER down AS nb
  FROM one WINDOW up AS (PARTITION BY a, b ORDER BY t ROWS UNBOUNDED PRECEDING), down AS (PARTITION BY a, b ORDER BY t DESC ROWS UNBOUNDED PRECEDING)),
sums AS (SELECT a || '|' || b AS items, 2 AS k, count(*) AS n, CAST(sum(CASE WHEN own THEN least(t - pb, nb - t) ELSE least(t - pa, na - t) END + 1) AS BIGINT) AS s FROM around GROUP BY a, b)
SELECT {PATTERN} FROM sums WHERE k * n * {den} >= s * {num}"""


def window_pairs_sql(name: str, w: int, min_freq: int) -> str:
    """CTEs up to found (items, value, sup_sum): pairs by the windows of length w within the sequence that hold both."""
    return f"""seq AS ({sequence_sql(name)}), n AS (SELECT max(t) AS n FROM seq),
sup AS (SELECT item, count(*) AS sup FROM seq GROUP BY item),
steps AS (SELECT unnest(generate_series(0, {w} - 1)) AS d),
basket AS (SELECT DISTINCT t - d AS a, item FROM seq, steps, n WHERE t - d BETWEEN 1 AND n - {w} + 1),
found AS (SELECT x.item || '|' || y.item AS items, CAST(count(*) AS DOUBLE) AS value, max(sx.sup + sy.sup) AS sup_sum FROM basket x JOIN basket y ON x.a = y.a AND x.item < y.item
  JOIN sup sx ON sx.item = x.item JOIN sup sy ON sy.item = y.item GROUP BY x.item, y.item HAVING count(*) >= {min_freq})"""
