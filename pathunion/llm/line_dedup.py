"""Line dedup by site-relative frequency, in DataFrame functions alone.

A line is boilerplate on a host when more than `ratio` of the host's pages hold it (and at least `min_pages` do).
Lines travel as two 64-bit hashes, counted with map-side combine, so a hot host or line meets no single task; only the
boilerplate hashes of a host come back, an array that can't exceed (lines of a page / ratio), and every page filters
its own lines in place: texts are never exploded and put together again. Pages meet those arrays by host and a random
salt. A host gets a salt for each `1 / cells` of all pages that it holds, so no salt of a host has more than that share;
hosts with more than one salt are fewer than `cells`, whatever the data, and broadcast.

Defined results: lines are trimmed of white space for comparison, blank lines are kept and never counted; a line
repeated in one page counts once for it; null texts stay null and count as pages without lines; a null host is a host
of its own; an empty table gives an empty table; other columns pass through under any name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, stage

#: A line on more than this share of a host's pages, and on this many at least, is boilerplate.
RATIO, MIN_PAGES = 0.1, 3
_EDGE = r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$"


def _hash(line: Column) -> Column:
    """128 bits of a trimmed line."""
    t = F.regexp_replace(line, _EDGE, "")
    return F.struct(F.xxhash64(t).alias("a"), F.xxhash64(F.lit(7), t).alias("b"))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def _filled(line: Column) -> Column:
    return line.rlike(r"[^\x20\x09-\x0D]")


def boilerplate(pages: DataFrame, host: str, text: str, ratio: float = RATIO, min_pages: int = MIN_PAGES) -> DataFrame:
    """(h, n_pages, lines): each host, its pages, and the hashes of its boilerplate lines (null for none)."""
    per_host = pages.groupBy(F.col(host).alias("h")).agg(F.count("*").alias("n_pages"))
    held = pages.select(F.col(host).alias("h"), F.explode(F.array_distinct(F.transform(F.filter(_lines(F.col(text)), _filled), _hash))).alias("x"))
    often = held.groupBy("h", "x.a", "x.b").agg(F.count("*").alias("n")).where(F.col("n") >= min_pages).withColumnRenamed("h", "h2")
    kept = often.join(per_host, F.col("h").eqNullSafe(F.col("h2"))).where(F.col("n") > F.lit(ratio) * F.col("n_pages"))
    lines = kept.groupBy(F.col("h").alias("h3")).agg(F.collect_list(F.struct("a", "b")).alias("lines"))
    return per_host.join(lines, F.col("h").eqNullSafe(F.col("h3")), "left").select("h", "n_pages", "lines")


def drop_boilerplate(pages: DataFrame, host: str, text: str, ratio: float = RATIO, min_pages: int = MIN_PAGES, keep_stats: bool = False, cells: int = 10_000) -> DataFrame:
    """All rows and columns of pages, `text` without boilerplate lines; with keep_stats, _n_lines and _n_dropped too."""
    cols = pages.columns
    low = stage(boilerplate(pages, host, text, ratio, min_pages), "hosts")
    total = low.agg(F.sum("n_pages")).first()[0] or 0
    n_salts = F.ceil(F.col("n_pages") * F.lit(cells) / F.lit(max(1, total))).cast("int")
    busy = low.where(n_salts > 1).select(F.col("h").alias("_busy_h"), n_salts.alias("_busy_n"))
    low = low.where(F.col("lines").isNotNull()).select(F.col("h").alias("_bp_h"), F.col("lines").alias("_bp_lines"), F.explode(F.sequence(F.lit(0), n_salts - 1)).alias("_bp_s"))
    packed = pages.select(F.struct(*[pages[c] for c in cols]).alias("_row"), F.col(host).alias("_h"), F.rand(5).alias("_u"))
    packed = packed.join(F.broadcast(busy), F.col("_h").eqNullSafe(F.col("_busy_h")), "left")
    packed = packed.select("_row", "_h", F.floor(F.col("_u") * F.coalesce("_busy_n", F.lit(1))).cast("int").alias("_salt"))
    got = packed.join(low, F.col("_h").eqNullSafe(F.col("_bp_h")) & (F.col("_salt") == F.col("_bp_s")), "left")
    lines = _lines(F.col("_row")[text])
    is_low = lambda x: _filled(x) & F.array_contains(F.col("_bp_lines"), _hash(x))
    left = F.when(F.col("_bp_lines").isNull(), F.col("_row")[text]).otherwise(F.array_join(F.filter(lines, lambda x: ~is_low(x)), "\n"))
    got = got.select("_row", F.when(F.col("_row")[text].isNull(), F.lit(None)).otherwise(left).alias("_text"))
    out = [F.col("_text").alias(c) if c == text else F.col("_row")[c].alias(c) for c in cols]
    if keep_stats:
        count = lambda c: F.coalesce(F.size(F.filter(_lines(c), _filled)), F.lit(0)).cast("long")
        out += [count(F.col("_row")[text]).alias("_n_lines"), (count(F.col("_row")[text]) - count(F.col("_text"))).alias("_n_dropped")]
    return got.select(*out)


def host_of(url: Column) -> Column:
    """Lower-case host of a URL, without port and user; null where there is none."""
    h = F.regexp_extract(F.lower(url), r"^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)
    return F.when(h != "", h)


#: Markup that holds no text, and tags that end a line.
_SILENT = r"(?s)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>|<!--.*?-->|<!DOCTYPE[^>]*>"
_BREAKS = r"</?(?:p|div|li|ul|ol|nav|h1|h2|h3|h4|h5|h6|br|tr|table|title|article|body|head|html|header|footer|section|main|aside)(?:\s[^>]*)?/?>"


def html_lines(html: Column) -> Column:
    """The text of a page with a line for each block element; entities stay as written."""
    t = F.regexp_replace(F.regexp_replace(F.regexp_replace(html, _SILENT, " "), _BREAKS, "\n"), r"<[^>]*>", "")
    return F.regexp_replace(t, r"[\x20\x09-\x0D]*\n[\x20\x09-\x0D\n]*", "\n")


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read(spark, sf_dir, "pages").select("page_id", host_of(F.col("url")).alias("host"), html_lines(F.col("html")).alias("text"))
    pages = stage(pages, "pages")  # markup is stripped once, for the counts and for the texts
    return drop_boilerplate(pages, "host", "text", keep_stats=True).select(
        "page_id", "host", F.col("_n_lines").alias("n_lines"), F.col("_n_dropped").alias("n_dropped"), "text"
    )


#: The same in DuckDB, on the lines themselves instead of their hashes.
ORACLE = rf"""
WITH p AS (
  SELECT page_id, nullif(regexp_extract(lower(url), '^[a-z][a-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)', 1), '') AS host,
         regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '{_SILENT}', ' ', 'g'), '{_BREAKS}', chr(10), 'g'),
           '<[^>]*>', '', 'g'), '[\x20\x09-\x0D]*\n[\x20\x09-\x0D\n]*', chr(10), 'g') AS text
  FROM pages),
l AS (SELECT page_id, host, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM p),
t AS (SELECT *, regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') AS k FROM l),
hosts AS (SELECT host, count(*) AS n_pages FROM p GROUP BY host),
low AS (SELECT t.host, k FROM t JOIN hosts h ON t.host IS NOT DISTINCT FROM h.host WHERE k <> '' GROUP BY t.host, k, n_pages
        HAVING count(DISTINCT page_id) >= {MIN_PAGES} AND count(DISTINCT page_id) > {RATIO}::DOUBLE * n_pages),
m AS (SELECT t.*, low.k IS NOT NULL AS bad FROM t LEFT JOIN low ON t.host IS NOT DISTINCT FROM low.host AND t.k = low.k)
SELECT p.page_id, p.host, coalesce(count(*) FILTER (k <> ''), 0)::BIGINT AS n_lines, coalesce(count(*) FILTER (bad), 0)::BIGINT AS n_dropped,
       CASE WHEN p.text IS NOT NULL THEN coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT bad), '') END AS text
FROM p LEFT JOIN m USING (page_id) GROUP BY p.page_id, p.host, p.text
"""
