"""Site-relative line frequency: lines that too large a share of a host's pages carries are boilerplate.

For each host, the pages that contain a line (each page once) are divided by the host's pages; lines whose
share exceeds ``ratio`` are dropped from all pages of the host. A line of a single page is not repeated, however
few pages the host has: ``min_pages`` is 2.

Defined results: blank lines (white space alone) are structure, neither counted nor dropped; null hosts are one
host; a null text stays null and counts as a page without lines; lines are compared exactly; a page all of whose
lines go keeps its row with an empty text. Repeated rows are pages of their own. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

RATIO, MIN_PAGES = 0.1, 2
#: White space besides line ends.
BLANK = " \t\r\v\f"
#: Frequent lines of all hosts together up to this many are broadcast; more are joined, each host in SALTS parts.
BROADCAST_LINES, SALTS = 200_000, 16


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def _blank(line: Column) -> Column:
    return F.btrim(line, F.lit(BLANK)) == ""


def _mark(line: Column) -> Column:
    return F.struct(F.xxhash64(line).alias("h"), F.length(line).alias("n"))


def _often(each: DataFrame, value: str, pages: DataFrame, ratio: float, min_pages: int) -> DataFrame:
    """(host, values): of rows (host, value), one per page, the values on too large a share of the host's pages.

    A host has at most (lines per page) / ratio of them, so that the arrays stay short.
    """
    seen = each.groupBy("host", value).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pages)
    p = pages.withColumnRenamed("host", "_host")
    above = seen.join(p, F.col("host").eqNullSafe(F.col("_host"))).where(F.col("n") > F.col("pages") * F.lit(ratio))
    return common.cut(above.groupBy("host").agg(F.array_sort(F.collect_list(value)).alias("values")))


def _with_values(df: DataFrame, host: str, often: DataFrame, how: str, names: tuple[str, str]) -> DataFrame:
    """``df`` with its host's values in a column of the second name.

    Few values are broadcast; more are joined by host and by a hash of the row, so that no host is one task's work.
    """
    key, values = names
    right = often.select(F.col("host").alias(key), F.col("values").alias(values))
    on = F.col(host).eqNullSafe(F.col(key))
    size = often.agg(F.coalesce(F.sum(F.size("values")), F.lit(0))).first()[0]
    if size <= BROADCAST_LINES:
        return df.join(F.broadcast(right), on, how).drop(key)
    salt, other = common.own_name(df, "_salt"), common.own_name(df, "_salts")
    left = df.withColumn(salt, F.pmod(F.xxhash64(*(F.col(f"`{c}`") for c in df.columns)), F.lit(SALTS)))
    right = right.withColumn(other, F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))))
    return left.join(right, on & (F.col(salt) == F.col(other)), how).drop(key, salt, other)


def boilerplate_lines(df: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES) -> DataFrame:
    """(host, values): the lines to drop, one row per host that has such lines.

    Lines are first counted by 64 bits of hash and their length, which moves little; those that are frequent so
    are then counted as they are, so that lines of equal hashes do not pass for each other.
    """
    rows = df.select(F.col(host).alias("host"), _lines(F.col(text)).alias("lines"))
    pages = rows.groupBy("host").agg(F.count(F.lit(1)).alias("pages"))
    full = F.filter("lines", lambda x: ~_blank(x))
    marks = rows.select("host", F.explode(F.array_distinct(F.transform(full, _mark))).alias("mark"))
    likely = _often(marks, "mark", pages, ratio, min_pages)
    near = _with_values(rows, "host", likely, "inner", ("_h", "_marks"))
    lines = near.select("host", F.explode(F.array_distinct(F.filter("lines", lambda x: ~_blank(x) & F.array_contains("_marks", _mark(x))))).alias("line"))
    return _often(lines, "line", pages, ratio, min_pages)


def drop_boilerplate(df: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES, dropped: str = "lines_dropped") -> DataFrame:
    """All columns of ``df`` with ``text`` cleaned, and the number of dropped lines in a further column ``dropped``.

    ValueError if ``df`` has a column of that name.
    """
    if dropped.lower() in (c.lower() for c in df.columns):
        raise ValueError(f"the table has a column {dropped!r}; choose another name for the count")
    often = boilerplate_lines(df, host, text, ratio, min_pages)
    key, values = common.own_name(df, "_host"), common.own_name(df, "_often")
    joined = _with_values(df, host, often, "left", (key, values))
    lines = _lines(F.col(text))
    kept = F.filter(lines, lambda x: _blank(x) | ~F.array_contains(F.col(values), x))
    same = F.col(values).isNull() | F.col(text).isNull()
    cleaned = F.when(same, F.col(text)).otherwise(F.array_join(kept, "\n"))
    gone = F.when(same, F.lit(0)).otherwise(F.size(lines) - F.size(kept))
    return joined.select(*(cleaned.alias(c) if c == text else F.col(f"`{c}`") for c in df.columns), gone.cast("long").alias(dropped))


def op9_line_frequency(spark, sf_dir: str) -> DataFrame:
    return drop_boilerplate(common.table(spark, sf_dir, "documents").select("doc_id", "source", "text"))


def op9_sql(ratio: float = RATIO, min_pages: int = MIN_PAGES) -> str:
    return f"""
WITH lines AS (
  SELECT doc_id, source, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos FROM documents
), pages AS (SELECT source, count(*) AS pages FROM documents GROUP BY source),
seen AS (SELECT source, line, count(DISTINCT doc_id) AS n FROM lines WHERE trim(line, ' ' || chr(9) || chr(13) || chr(11) || chr(12)) <> '' GROUP BY source, line),
often AS (SELECT s.source, s.line FROM seen s JOIN pages p ON s.source IS NOT DISTINCT FROM p.source WHERE n >= {min_pages} AND n > pages * CAST({ratio} AS DOUBLE)),
marked AS (SELECT l.doc_id, l.line, l.pos, o.line IS NOT NULL AS gone FROM lines l LEFT JOIN often o ON l.source IS NOT DISTINCT FROM o.source AND l.line = o.line),
cleaned AS (
  SELECT doc_id, coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '') AS text, count(*) FILTER (WHERE gone) AS lines_dropped
  FROM marked GROUP BY doc_id
)
SELECT d.doc_id, d.source, CASE WHEN d.text IS NULL THEN NULL ELSE c.text END AS text, coalesce(c.lines_dropped, 0) AS lines_dropped
FROM documents d LEFT JOIN cleaned c ON d.doc_id = c.doc_id
"""
