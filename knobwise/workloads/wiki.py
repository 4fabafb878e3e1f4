"""Wiki workload: eight transactions on articles (pages), revisions (documents) and watch lists (conversations)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import table
from ..functions.scalar import uniform, uniform_col

REQUESTS = 5000


def requests(spark, n_pages: int, n: int = REQUESTS, seed: int = 9) -> DataFrame:
    """(req, page_id): a skewed stream of page requests."""
    u = uniform_col(seed, F.col("id"))
    return spark.range(n).select(F.col("id").alias("req"), F.floor(F.lit(n_pages) * u * u).cast("bigint").alias("page_id"))


def watches(conversations: DataFrame, n_pages: int) -> DataFrame:
    """(user, page_id): every turn of a conversation watches a page."""
    return conversations.select(F.col("conv_id").alias("user"), ((F.col("conv_id") * 31 + F.col("turn") * 7) % F.lit(n_pages)).alias("page_id")).distinct()


def read_anonymous(pages: DataFrame, req: DataFrame) -> DataFrame:
    """Hits and bytes by page: requests are counted before the join, so a hot page is one row."""
    hits = req.groupBy("page_id").agg(F.count("*").alias("hits"))
    return pages.join(hits, "page_id").select("page_id", "hits", (F.col("hits") * F.length("html")).alias("chars"))


def read_as_user(pages: DataFrame, req: DataFrame, watched: DataFrame, users: int) -> DataFrame:
    """The same for logged-in users, with whether they watch the page."""
    who = req.withColumn("user", F.col("req") % users)
    flags = who.join(watched.withColumn("w", F.lit(1)), ["user", "page_id"], "left")
    return flags.join(pages.select("page_id"), "page_id", "left_semi").groupBy("page_id").agg(F.count("*").alias("hits"), F.sum(F.coalesce("w", F.lit(0))).cast("bigint").alias("watching"))


def edit(revisions: DataFrame, suffix: str) -> DataFrame:
    """A new revision of every document: text grown, length computed anew, ids after the greatest."""
    top = revisions.agg((F.max("doc_id") + 1).alias("__n"))
    new = revisions.crossJoin(F.broadcast(top)).select((F.col("doc_id") + F.col("__n")).alias("doc_id"), F.concat(F.coalesce("text", F.lit("")), F.lit(suffix)).alias("text"), "lang", "source")
    new = new.withColumn("n_chars", F.length("text").cast("bigint"))
    return revisions.select("doc_id", "text", "lang", "source", "n_chars").unionByName(new.select("doc_id", "text", "lang", "source", "n_chars"))


def watch_list(revisions: DataFrame, watched: DataFrame, n_pages: int, last: int = 3) -> DataFrame:
    """Per user the latest revisions of the pages watched (a revision belongs to page doc_id mod pages)."""
    r = revisions.select("doc_id", (F.col("doc_id") % n_pages).alias("page_id"))
    w = Window.partitionBy("user").orderBy(F.desc("doc_id"))
    return watched.join(r, "page_id").withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= last).select("user", "page_id", "doc_id")


def history(revisions: DataFrame) -> DataFrame:
    """Revisions of every source in order, with the change of length."""
    w = Window.partitionBy("source").orderBy("doc_id")
    return revisions.select("source", "doc_id", F.row_number().over(w).alias("nth"), (F.col("n_chars") - F.coalesce(F.lag("n_chars").over(w), F.lit(0))).alias("change"))


def recent(revisions: DataFrame, k: int = 50) -> DataFrame:
    return revisions.orderBy(F.desc("doc_id")).limit(k).select("doc_id", "source", "n_chars")


def _pages(s, d):
    return table(s, d, "pages")


def _n(s, d):
    return _pages(s, d).count()


def _watched(s, d):
    return watches(table(s, d, "conversations"), _n(s, d))


def _users(s, d):
    return table(s, d, "conversations").agg(F.max("conv_id") + 1).first()[0]


def _count(w):
    return w.groupBy("user").agg(F.count("*").alias("n"), F.sum("page_id").alias("pages"))


_N = "(SELECT count(*) FROM pages)"
_U = uniform("concat_ws('|', 9, i)", False)
_REQ = f"r AS (SELECT i AS req, CAST(floor({_N} * {_U} * {_U}) AS BIGINT) AS page_id FROM range({REQUESTS}) x(i))"
_W = f"w AS (SELECT DISTINCT conv_id AS \"user\", (conv_id * 31 + turn * 7) % {_N} AS page_id FROM conversations)"
_COUNT = 'SELECT "user", count(*) AS n, CAST(sum(page_id) AS BIGINT) AS pages'

QUERIES = {
    "wiki_read_anon": (lambda s, d: read_anonymous(_pages(s, d), requests(s, _n(s, d))), f"WITH {_REQ} SELECT page_id, count(*) AS hits, count(*) * max(length(html)) AS chars FROM r JOIN pages USING (page_id) GROUP BY 1"),
    "wiki_read_user": (
        lambda s, d: read_as_user(_pages(s, d), requests(s, _n(s, d)), _watched(s, d), _users(s, d)),
        f"WITH {_REQ}, {_W}, q AS (SELECT page_id, req % (SELECT max(conv_id) + 1 FROM conversations) AS u FROM r WHERE page_id IN (SELECT page_id FROM pages)) SELECT q.page_id, count(*) AS hits, CAST(sum(CASE WHEN w.page_id IS NULL THEN 0 ELSE 1 END) AS BIGINT) AS watching FROM q LEFT JOIN w ON w.\"user\" = q.u AND w.page_id = q.page_id GROUP BY 1",
    ),
    "wiki_edit": (
        lambda s, d: edit(table(s, d, "documents"), " edited").groupBy("source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.max("doc_id").alias("last")),
        "WITH u AS (SELECT doc_id, source, n_chars FROM documents UNION ALL SELECT doc_id + (SELECT max(doc_id) + 1 FROM documents), source, length(coalesce(text, '') || ' edited') FROM documents) SELECT source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, max(doc_id) AS last FROM u GROUP BY 1",
    ),
    "wiki_watch_add": (
        lambda s, d: _count(_watched(s, d).unionByName(_watched(s, d).select("user", (F.col("page_id") + 1).alias("page_id"))).distinct()),
        f"WITH {_W}, a AS (SELECT * FROM w UNION SELECT \"user\", page_id + 1 FROM w) {_COUNT} FROM a GROUP BY 1",
    ),
    "wiki_watch_remove": (
        lambda s, d: _count(_watched(s, d).join(_watched(s, d).select("user", (F.col("page_id") + 7).alias("page_id")), ["user", "page_id"], "left_anti")),
        f"WITH {_W} {_COUNT} FROM w WHERE (\"user\", page_id) NOT IN (SELECT (\"user\", page_id + 7) FROM w) GROUP BY 1",
    ),
    "wiki_watch_list": (
        lambda s, d: watch_list(table(s, d, "documents"), _watched(s, d), _n(s, d)),
        f"WITH {_W}, r AS (SELECT doc_id, doc_id % {_N} AS page_id FROM documents) SELECT \"user\", page_id, doc_id FROM w JOIN r USING (page_id) QUALIFY row_number() OVER (PARTITION BY \"user\" ORDER BY doc_id DESC) <= 3",
    ),
    "wiki_history": (lambda s, d: history(table(s, d, "documents")), "SELECT source, doc_id, CAST(row_number() OVER w AS INT) AS nth, n_chars - coalesce(lag(n_chars) OVER w, 0) AS change FROM documents WINDOW w AS (PARTITION BY source ORDER BY doc_id)"),
    "wiki_recent": (lambda s, d: recent(table(s, d, "documents")), "SELECT doc_id, source, n_chars FROM documents ORDER BY doc_id DESC LIMIT 50"),
}
