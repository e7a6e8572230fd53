"""Boilerplate lines of sites, by the share of a site's pages that hold them.

Pages become lines (block tags and line ends separate them, other tags go, scripts and styles
go). For each host the pages that contain a line are divided by the host's pages; lines
above the ratio are dropped from that host's pages, unless fewer than MIN_HOLDING pages hold
them (a line of one page repeats nowhere, whatever the ratio). A host can have at most
(mean lines of a page / ratio) such lines, so each host's list is small whatever its size, and
hosts reach their pages salted, so a hot host spreads over all tasks. All of it is
DataFrame functions.

Defined cases: null html is a page without lines; a null url or one without a host counts as
the host ''; null and repeated ids are rows like others; a line that a page repeats counts once
for the page and all its repeats go; lines are compared after trimming, and empty ones are
no lines; an empty table gives an empty result; hosts with fewer than min_pages pages keep
all lines; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

RATIO, MIN_PAGES, MIN_HOLDING, SALTS = 0.3, 3, 2, 64
#: Patterns for both Java and RE2.
DROP = [r"(?is)<script[^>]*>.*?</script>", r"(?is)<style[^>]*>.*?</style>", r"(?s)<!--.*?-->"]
BREAK = r"(?i)</?(?:p|div|br|li|ul|ol|nav|h[1-6]|tr|table|header|footer|title|body|head|html|section|article|aside|main|blockquote|pre|form)(?:[ /][^>]*)?>"
TAG = r"<[^>]*>"
ENTITIES = [("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")]
HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)"


def html_lines(html: Column) -> Column:
    """The lines of a page, trimmed, without empty ones."""
    x = F.coalesce(html, F.lit(""))
    for p in DROP:
        x = F.regexp_replace(x, p, "")
    x = F.regexp_replace(F.regexp_replace(x, BREAK, "\n"), TAG, "")
    for a, b in ENTITIES:
        x = F.replace(x, F.lit(a), F.lit(b))
    return F.filter(F.transform(F.split(x, r"[\r\n]+"), lambda s: F.trim(s)), lambda s: s != "")


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), HOST, 1))


def boilerplate_lines(lines: DataFrame, ratio: float = RATIO, min_pages: int = MIN_PAGES, min_holding: int = MIN_HOLDING) -> DataFrame:
    """host, dropped (the lines over the ratio) from rows of host, lines."""
    totals = lines.groupBy("host").agg(F.count(F.lit(1)).alias("pages"))
    each = lines.select("host", F.explode(F.array_distinct("lines")).alias("line"))
    holding = each.groupBy("host", "line").agg(F.count(F.lit(1)).alias("holding")).where(F.col("holding") >= min_holding)
    over = holding.join(totals.where(F.col("pages") >= min_pages), "host").where(F.col("holding") > F.lit(ratio) * F.col("pages"))
    return over.groupBy("host").agg(F.collect_list("line").alias("dropped"))


def site_lines(pages: DataFrame, ratio: float = RATIO, min_pages: int = MIN_PAGES, min_holding: int = MIN_HOLDING, salts: int = SALTS) -> DataFrame:
    """One row per page: page_id, host, n_lines, n_dropped, text (the lines that stay)."""
    lines = pages.select(F.col("page_id"), host_of(F.col("url")).alias("host"), html_lines(F.col("html")).alias("lines"))
    found = boilerplate_lines(lines.select("host", "lines"), ratio, min_pages, min_holding)
    found = found.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    salted = lines.withColumn("salt", F.pmod(F.xxhash64("page_id"), F.lit(salts)).cast("int"))
    both = salted.join(found, ["host", "salt"], "left")
    kept = F.when(F.col("dropped").isNull(), F.col("lines")).otherwise(F.filter("lines", lambda s: ~F.array_contains(F.col("dropped"), s)))
    return both.withColumn("kept", kept).select(
        "page_id",
        "host",
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size("kept")).cast("long").alias("n_dropped"),
        F.array_join("kept", "\n").alias("text"),
    )


def _sql_lines() -> str:
    quote = lambda s: "'" + s.replace("'", "''") + "'"
    x = "coalesce(html, '')"
    for p in DROP:
        x = f"regexp_replace({x}, {quote(p)}, '', 'g')"
    x = f"regexp_replace(regexp_replace({x}, {quote(BREAK)}, chr(10), 'g'), {quote(TAG)}, '', 'g')"
    for a, b in ENTITIES:
        x = f"replace({x}, {quote(a)}, {quote(b)})"
    return f"list_filter(list_transform(regexp_split_to_array({x}, '[\\r\\n]+'), lambda s: trim(s)), lambda s: s <> '')"


SQL = f"""
    WITH l AS (SELECT page_id, lower(regexp_extract(coalesce(url, ''), '{HOST}', 1)) AS host, {_sql_lines()} AS lines FROM pages),
    t AS (SELECT host, count(*) AS pages FROM l GROUP BY host),
    e AS (SELECT host, unnest(list_distinct(lines)) AS line FROM l),
    h AS (SELECT host, line, count(*) AS holding FROM e GROUP BY host, line HAVING count(*) >= {MIN_HOLDING}),
    o AS (SELECT h.host, list(line) AS dropped FROM h JOIN t USING (host) WHERE pages >= {MIN_PAGES} AND holding > {RATIO} * pages GROUP BY h.host),
    k AS (SELECT page_id, l.host, lines, CASE WHEN dropped IS NULL THEN lines ELSE list_filter(lines, lambda s: NOT list_contains(dropped, s)) END AS kept
          FROM l LEFT JOIN o ON l.host = o.host)
    SELECT page_id, host, len(lines) AS n_lines, len(lines) - len(kept) AS n_dropped, coalesce(array_to_string(kept, chr(10)), '') AS text FROM k
"""
