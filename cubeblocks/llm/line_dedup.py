"""Site-relative line deduplication: a line that stands on too large a share of its host's pages is boilerplate and is dropped.

Per host, the pages containing a line (once per page) are divided by the host's pages. Lines are compared without outer
white space, by two 64-bit hashes; blank lines are never boilerplate. A line needs `min_pages` pages and a share above `ratio`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD_SEPARATORS, documents, free_name, shielded

RATIO = 0.1
MIN_PAGES = 3
_NO_HOST = "\u0000null"


def host_of(url: Column) -> Column:
    """The host of a URL, lower-cased, without user, port and a leading www."""
    host = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)", 1))
    return F.regexp_replace(host, r"^www\.", "")


def _bare(line: Column) -> Column:
    return F.btrim(line, F.lit(WORD_SEPARATORS))


def _mark(bare: Column) -> Column:
    return F.struct(F.xxhash64(bare).alias("a"), F.xxhash64(bare, F.lit("second")).alias("b"))


def boilerplate(pages: DataFrame, ratio: float = RATIO, min_pages: int = MIN_PAGES) -> DataFrame:
    """Lines to drop (_bhost, _bmark, n_pages, n_host) of pages (_host, _text)."""
    totals = pages.groupBy("_host").agg(F.count(F.lit(1)).alias("n_host")).withColumnRenamed("_host", "_thost")
    counts = _lines(pages.select("_host", "_text")).groupBy("_host", "_mark").agg(F.count(F.lit(1)).alias("n_pages")).where(F.col("n_pages") >= min_pages)
    shares = counts.join(totals, F.col("_host") == F.col("_thost")).where(F.col("n_pages") > ratio * F.col("n_host"))
    return shares.select(F.col("_host").alias("_bhost"), F.col("_mark").alias("_bmark"), "n_pages", "n_host")


def _lines(pages: DataFrame) -> DataFrame:
    """One row per page and different non-blank line: all columns but _text, and _mark."""
    bare = F.filter(F.array_distinct(F.transform(F.split("_text", "\n"), _bare)), lambda x: x != "")
    rest = [c for c in pages.columns if c != "_text"]
    return pages.select(*rest, F.explode(bare).alias("_line")).select(*rest, _mark(F.col("_line")).alias("_mark"))


def drop_boilerplate(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", host=None, ratio: float = RATIO, min_pages: int = MIN_PAGES, report: bool = False) -> DataFrame:
    """docs with the boilerplate lines of each host taken out of the text; with report, also _n_lines and _n_dropped (with an underscore more each
    where docs has columns of those names).

    host: a function from docs' columns (by name) to the host's column; by default the column source.
    A null text stays null, a text of which nothing is left becomes empty; pages without host form a host of their own; every
    row counts as a page, repeated rows too; a text of any length counts whole; an empty table gives no rows; other columns pass through
    whatever their names.
    """
    names = docs.columns
    docs, own, restored = shielded(docs)
    text, key = own[text_col], own[id_col]
    host = F.coalesce(host(own) if host is not None else own["source"], F.lit(_NO_HOST))
    pages = docs.select(key.alias("_id"), host.alias("_host"), text.alias("_text"))
    bad = boilerplate(pages.select("_host", "_text"), ratio, min_pages)
    hits = _lines(pages).join(bad, (F.col("_host") == F.col("_bhost")) & (F.col("_mark") == F.col("_bmark")), "left_semi")
    per_page = hits.groupBy(F.col("_id").alias("_hid"), F.col("_host").alias("_hhost")).agg(F.collect_set("_mark").alias("_drop"))
    joined = docs.withColumn("_host", host).join(per_page, key.eqNullSafe(F.col("_hid")) & (F.col("_host") == F.col("_hhost")), "left")
    kept = F.filter(F.split(text, "\n"), lambda x: ~F.array_contains(F.col("_drop"), _mark(_bare(x))))
    clean = F.when(F.col("_drop").isNull(), text).otherwise(F.array_join(kept, "\n"))
    out = [clean.alias(n) if n == text_col else c for n, c in zip(names, restored, strict=True)]
    if report:
        before = F.when(text.isNull(), F.lit(0)).otherwise(F.size(F.split(text, "\n"))).cast("long")
        after = F.when(F.col("_drop").isNull(), before).otherwise(F.size(kept).cast("long"))
        out += [before.alias(free_name("_n_lines", names)), (before - after).alias(free_name("_n_dropped", names))]
    return joined.select(*out)


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "source", "text")
    done = drop_boilerplate(docs, report=True)
    return done.select("doc_id", F.col("_n_lines").alias("n_lines"), F.col("_n_dropped").alias("n_dropped"), "text")


SQL = {
    "op10_line_dedup": f"""
with d as (select row_number() over () as rid, doc_id, coalesce(source, chr(1)) as host, text from documents),
l as (
  select rid, doc_id, host, pos, line, trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)) as bare
  from (select rid, doc_id, host, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) as pos from d)),
n as (select host, count(*) as pages from d group by host),
c as (select host, bare, count(distinct rid) as k from l where bare <> '' group by all),
bad as (select host, bare from c join n using (host) where k >= {MIN_PAGES} and k > {RATIO} * pages),
x as (select l.*, bad.bare is not null as gone from l left join bad on l.host = bad.host and l.bare = bad.bare),
r as (
  select rid, count(*)::bigint as n_lines, count(*) filter (gone)::bigint as n_dropped,
    coalesce(string_agg(line, chr(10) order by pos) filter (not gone), '') as cleaned from x group by rid)
select doc_id, coalesce(n_lines, 0)::bigint as n_lines, coalesce(n_dropped, 0)::bigint as n_dropped,
  case when text is null then null else cleaned end as text
from d left join r using (rid)"""
}
