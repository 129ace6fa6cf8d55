"""URL filter: a tree of path templates per host.

A URL is its lower-cased host and its path segments, then the sorted names of its query
parameters as a last segment; fragment, scheme and trailing slash don't count. Level by
level, the children of a template are generalised: where a node has many different
segments that rarely repeat, they all become '*'. Of the remaining children, those whose
share of bad labels is not told apart from their siblings' by a two-proportion z-test
are merged into one branch '+'. A template is rejected when the share of bad pages among
its labelled ones, smoothed towards the share of all pages, reaches `reject`.

A page's label is that of the document whose number is the last number of its path;
bad means quality 0 or toxic 1. Null, empty and unparsable URLs get the host '' and no
template and are kept. Repeated pages count one by one, and rows that share a page id are
each judged by their own URL. Segments beyond the first `depth` of a URL become one wildcard tail
'**', so a freak URL costs no rounds of its own. Labels that repeat a document count as bad if any is.
Only the named columns are read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .support import discard, staged

DISTINCT = 8
REPEAT = 4.0
Z = 1.96
WEIGHT = 20.0
REJECT = 0.5
DEPTH = 32


def parsed(pages: DataFrame, id_col: str, url_col: str) -> DataFrame:
    u = F.lower(F.trim(F.col(url_col)))
    bare = F.regexp_replace(F.regexp_replace(u, r"^[a-z][a-z0-9+.\-]*://", ""), r"#.*$", "")
    host = F.regexp_extract(bare, r"^([^/?]*)", 1)
    path = F.regexp_replace(F.regexp_replace(bare, r"\?.*$", ""), r"^[^/]*", "")
    query = F.regexp_extract(bare, r"\?(.*)$", 1)
    seg = F.filter(F.split(path, "/"), lambda x: x != "")
    names = F.array_join(F.array_sort(F.array_distinct(F.filter(F.transform(F.split(query, "&"), lambda x: F.regexp_extract(x, r"^([^=]*)", 1)), lambda x: x != ""))), "&")
    return (pages.select(F.col(id_col).alias("page"), F.coalesce(host, F.lit("")).alias("host"), path.alias("path"), seg.alias("seg"), names.alias("names"))
            .select("page", "host", F.when(F.col("host") != "", F.concat("seg", F.array(F.concat(F.lit("?"), "names")))).alias("seg"),
                    F.expr(r"try_cast(regexp_extract(path, '([0-9]+)[^0-9]*$', 1) as bigint)").alias("doc")))


def _level(cur: DataFrame, distinct: int, repeat: float, z: float) -> DataFrame:
    """(host, template, child, symbol): what every child of every template is called from now on.

    The stages work on counts by (host, template, child), so a hot host is summed map-side.
    """
    child = cur.where("child is not null").groupBy("host", "template", "child").agg(
        F.count("*").alias("n"), F.count("bad").alias("m"), F.coalesce(F.sum("bad"), F.lit(0)).alias("b"))
    # a node may have very many children, so the totals are joined, not windowed
    node = child.groupBy("host", "template").agg(F.sum("n").alias("nn"), F.count("*").alias("kinds"), F.sum("m").alias("mm"), F.sum("b").alias("bb"))
    j = child.join(node, ["host", "template"])
    wild = (F.col("kinds") >= distinct) & (F.col("nn") < repeat * F.col("kinds"))
    om, ob = F.col("mm") - F.col("m"), F.col("bb") - F.col("b")
    pool = F.col("bb") / F.col("mm")
    gap = F.col("b") / F.col("m") - ob / om
    apart = (F.col("m") > 0) & (om > 0) & (gap * gap > z * z * pool * (1 - pool) * (1 / F.col("m") + 1 / om) + 1e-12)
    merged = ~F.coalesce(apart, F.lit(False)) & (F.col("kinds") > 1)
    return j.select("host", "template", "child", F.when(wild, "*").when(merged, "+").otherwise(F.col("child")).alias("symbol"))


def templates(pages: DataFrame, labels: DataFrame, id_col: str = "page_id", url_col: str = "url", label_id: str = "doc_id",
              distinct: int = DISTINCT, repeat: float = REPEAT, z: float = Z, depth: int = DEPTH) -> DataFrame:
    """(page, host, template, bad) of every row; template is null without a host."""
    bad = labels.where(F.col(label_id).isNotNull()).groupBy(F.col(label_id).alias("doc")).agg(
        F.max(F.when((F.col("quality") == 0) | (F.col("toxic") == 1), 1).when(F.col("quality").isNotNull() | F.col("toxic").isNotNull(), 0)).alias("bad"))
    start = F.when(F.col("host") != "", F.lit(""))
    cur = staged(parsed(pages, id_col, url_col).join(bad, "doc", "left").select("page", "host", "seg", F.when(F.col("host") != "", F.col("bad")).alias("bad"), start.alias("template")), "urls")
    longest = cur.agg(F.max(F.size("seg"))).first()[0] or 0
    for k in range(min(longest, depth)):
        own = cur.withColumn("child", F.get("seg", F.lit(k)))
        names = _level(own, distinct, repeat, z)
        old, cur = cur, staged(own.join(names, ["host", "template", "child"], "left").select(
            "page", "host", "seg", "bad", F.when(F.col("child").isNull(), F.col("template")).otherwise(F.concat("template", F.lit("/"), "symbol")).alias("template")), "urls")
        discard(old)
    tail = F.when(F.size("seg") > depth, F.concat("template", F.lit("/**"))).otherwise(F.col("template"))
    return cur.select("page", "host", tail.alias("template"), "bad")


def url_filter(pages: DataFrame, labels: DataFrame, id_col: str = "page_id", url_col: str = "url", label_id: str = "doc_id",
               weight: float = WEIGHT, reject: float = REJECT, **kw) -> DataFrame:
    """(id, host, template, pages, labelled, bad_share, keep) of every row."""
    t = templates(pages, labels, id_col, url_col, label_id, **kw)
    per = t.where("host <> ''").groupBy("host", "template").agg(F.count("*").alias("pages"), F.count("bad").alias("labelled"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bads"))
    per = staged(per, "templates")
    base = per.agg(F.sum("bads").alias("b"), F.sum("labelled").alias("m"))
    share = F.expr(f"(bads + {weight}e0 * coalesce(b / nullif(m, 0), 0e0)) / (labelled + {weight}e0)")
    per = per.crossJoin(F.broadcast(base)).select("host", "template", "pages", "labelled", (F.floor(share * 1e6 + 0.4931) / 1e6).alias("bad_share"))
    return t.join(per, ["host", "template"], "left").select(F.col("page").alias(id_col), "host", "template", "pages", "labelled", "bad_share",
                                                            F.coalesce(F.col("bad_share") < reject, F.lit(True)).alias("keep"))


def _oracle(levels: int = 3) -> str:
    parts = [r"""
u0 AS (SELECT page_id AS page, regexp_replace(regexp_replace(lower(trim(url)), '^[a-z][a-z0-9+.\-]*://', ''), '#.*$', '') AS bare FROM pages WHERE url IS NOT NULL),
u1 AS (SELECT page, regexp_extract(bare, '^([^/?]*)', 1) AS host, regexp_replace(regexp_replace(bare, '\?.*$', ''), '^[^/]*', '') AS path,
  regexp_extract(bare, '\?(.*)$', 1) AS query FROM u0),
u2 AS (SELECT page, host, TRY_CAST(regexp_extract(path, '([0-9]+)[^0-9]*$', 1) AS BIGINT) AS doc,
  list_concat(list_filter(string_split(path, '/'), lambda x: x <> ''), ['?' || array_to_string(list_sort(list_distinct(list_filter(
    list_transform(string_split(query, '&'), lambda x: regexp_extract(x, '^([^=]*)', 1)), lambda x: x <> ''))), '&')]) AS seg FROM u1 WHERE host <> ''),
lab AS (SELECT doc_id AS doc, max(CASE WHEN quality = 0 OR toxic = 1 THEN 1 WHEN quality IS NOT NULL OR toxic IS NOT NULL THEN 0 END) AS bad
  FROM labels WHERE doc_id IS NOT NULL GROUP BY doc_id),
t0 AS (SELECT page, host, seg, bad, '' AS template FROM u2 LEFT JOIN lab USING (doc))"""]
    for k in range(levels):
        parts.append(f"""
c{k} AS (SELECT host, template, seg[{k + 1}] AS child, count(*) AS n, count(bad) AS m, coalesce(sum(bad), 0) AS b FROM t{k} WHERE seg[{k + 1}] IS NOT NULL GROUP BY ALL),
n{k} AS (SELECT host, template, sum(n) AS nn, count(*) AS kinds, sum(m) AS mm, sum(b) AS bb FROM c{k} GROUP BY ALL),
s{k} AS (SELECT c.host, c.template, c.child, CASE WHEN kinds >= 8 AND nn < 4e0 * kinds THEN '*'
  WHEN kinds > 1 AND NOT coalesce(m > 0 AND mm - m > 0 AND pow(b / m - (bb - b) / nullif(mm - m, 0), 2)
    > 1.96e0 * 1.96e0 * (bb / mm) * (1 - bb / mm) * (1e0 / m + 1e0 / nullif(mm - m, 0)) + 1e-12, false) THEN '+' ELSE c.child END AS symbol
  FROM c{k} c JOIN n{k} n ON c.host = n.host AND c.template = n.template),
t{k + 1} AS (SELECT t.page, t.host, t.seg, t.bad, CASE WHEN s.symbol IS NULL THEN t.template ELSE t.template || '/' || s.symbol END AS template
  FROM t{k} t LEFT JOIN s{k} s ON t.host = s.host AND t.template = s.template AND t.seg[{k + 1}] = s.child)""")
    return "WITH" + ",".join(parts) + f""",
per AS (SELECT host, template, count(*) AS pages, count(bad) AS labelled, coalesce(sum(bad), 0) AS bads FROM t{levels} GROUP BY ALL),
base AS (SELECT CAST(sum(bads) AS DOUBLE) AS b, sum(labelled) AS m FROM per),
sc AS (SELECT host, template, pages, labelled, floor((bads + 20e0 * coalesce(b / nullif(m, 0), 0e0)) / (labelled + 20e0) * 1e6 + 0.4931e0) / 1e6 AS bad_share FROM per, base)
SELECT p.page_id, coalesce(t.host, '') AS host, t.template, sc.pages, sc.labelled, sc.bad_share, coalesce(sc.bad_share < 0.5e0, true) AS keep
FROM pages p LEFT JOIN t{levels} t ON p.page_id = t.page LEFT JOIN sc ON sc.host = t.host AND sc.template = t.template"""


ORACLE = _oracle()
