"""Line deduplication by site-relative frequency.

For each host, the pages that hold a line are divided by the host's pages; lines above the
boilerplate ratio are dropped from all of the host's pages. A line counts once a page, trimmed of spaces;
empty lines are neither counted nor dropped.

Only 64-bit keys of lines are shuffled. Counts are summed before the shuffle, so a hot host or a line
that most pages have costs each task one row. The few keys above the ratio go back to the pages as one
array for each page.

A null host is a host of its own, a null text stays null, a page whose lines all go becomes the empty text.
Repeated or null ids are safe: pages are told apart by id and a hash of their text, and a page's array only ever removes lines that are
boilerplate on its own host. Texts of any length are split in their own row. Other columns pass unchanged, but with `counts` for older ones named n_lines and n_dropped, which the new ones replace.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _lines(text: str) -> Column:
    return F.split(F.col(text), "\n", -1)


def _key(host: Column, line: Column) -> Column:
    return F.xxhash64(host, F.trim(line))


def boilerplate(pages: DataFrame, host: Column, text: str = "text", ratio: float = 0.05, min_pages: int = 3) -> DataFrame:
    """Keys of the lines to drop, with host, the pages that hold the line and all pages of the host."""
    host = F.coalesce(F.concat(F.lit("="), host), F.lit(""))
    keys = F.array_distinct(F.transform(F.filter(_lines(text), lambda x: F.trim(x) != ""), lambda x: _key(host, x)))
    counts = pages.select(
        host.alias("__tl_host"),
        F.explode(keys).alias("__tl_key"),
    ).groupBy("__tl_host", "__tl_key").agg(F.count("*").alias("n_pages")).where(F.col("n_pages") >= min_pages)
    sizes = pages.select(host.alias("__tl_host")).groupBy("__tl_host").agg(F.count("*").alias("host_pages"))
    return counts.join(sizes, "__tl_host").where(F.col("n_pages") > ratio * F.col("host_pages"))


def drop_boilerplate(pages: DataFrame, host: Column, id_col: str = "doc_id", text: str = "text", ratio: float = 0.05, min_pages: int = 3, counts: bool = True) -> DataFrame:
    """The pages with `text` cleaned and, with `counts`, two more columns: n_lines and n_dropped."""
    keyed = F.coalesce(F.concat(F.lit("="), host), F.lit(""))
    found = boilerplate(pages, host, text, ratio, min_pages).select("__tl_key")
    each = pages.select(
        F.col(id_col).alias("__tl_id"),
        F.xxhash64(text).alias("__tl_text"),
        F.explode(F.array_distinct(F.transform(_lines(text), lambda x: _key(keyed, x)))).alias("__tl_key"),
    )
    drops = each.join(found, "__tl_key", "left_semi").groupBy("__tl_id", "__tl_text").agg(F.collect_set("__tl_key").alias("__tl_drop"))
    same = pages[id_col].eqNullSafe(drops["__tl_id"]) & (F.xxhash64(pages[text]) == drops["__tl_text"])
    joined = pages.join(drops, same, "left").withColumn("__tl_all", _lines(text))
    kept = F.filter("__tl_all", lambda x: (F.trim(x) == "") | ~F.array_contains("__tl_drop", _key(keyed, x)))
    joined = joined.withColumn("__tl_kept", F.when(F.col("__tl_drop").isNull(), F.col("__tl_all")).otherwise(kept))
    size = lambda c: F.coalesce(F.size(c), F.lit(0)).cast("long")
    n_lines = F.when(F.col("__tl_all").isNull(), F.lit(0).cast("long")).otherwise(size("__tl_all"))
    n_kept = F.when(F.col("__tl_kept").isNull(), F.lit(0).cast("long")).otherwise(size("__tl_kept"))
    clean = F.when(F.col("__tl_drop").isNull(), F.col(text)).otherwise(F.array_join("__tl_kept", "\n"))
    more = [n_lines.alias("n_lines"), (n_lines - n_kept).alias("n_dropped")] if counts else []
    return joined.select(*[clean.alias(text) if c == text else pages[c] for c in pages.columns if not counts or c not in ("n_lines", "n_dropped")], *more)
