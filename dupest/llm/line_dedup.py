"""Line dedup by site-relative frequency, with DataFrame functions alone.

Pages are grouped by host.  A line's frequency is the number of the host's pages that hold
it, divided by the host's pages; pages of equal text count once, so that a copied page does
not turn its own lines into boilerplate.  Lines above the ratio (and on enough pages) go.

Scale: lines of a page are made distinct before they leave the row and counted with partial
sums, so a host with a third of all pages is spread over its many lines.  A host's
boilerplate lines number at most (its lines per page) / ratio, since each is on more than
that share of the pages: the list beside each host is bounded by its average page and never
by its number of pages.  It is joined to the pages by host: broadcast if it is counted and
small, so that texts are not shuffled; otherwise shuffled, with skewed hosts split.

Defined results: lines are cut at ``\\n`` and compared without outer white space; lines
without a word are never counted and always kept; null text stays null, a null host is a
host of its own; a page that loses all lines keeps an empty text; repeated rows are one
page for the frequency and are all cleaned; other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.llm.shared import SPACE, fresh, let
from dupest.sources.storage import kept

#: Licence and rights notices stand on 0.5 to 2 % of a source's distinct texts: the ratio is set at the foot of that.
RATIO, LEAST_PAGES = 0.005, 5
#: Boilerplate hashes up to this many are sent to every executor (8 MB); beyond it the join shuffles.
SMALL_LINES = 1_000_000
#: Cells of a host's list, at most: a line is looked up in one cell, so that a long list costs a row no more than a short one.
CELLS = 1024


def trimmed(line: Column) -> Column:
    return F.regexp_replace(line, rf"^{SPACE}+|{SPACE}+$", "")


def boilerplate(pages: DataFrame, host: Column, text: Column, ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """host, lines: the hashes of each host's boilerplate lines."""
    rows = pages.select(F.coalesce(host.cast("string"), F.lit("\0")).alias("host"), text.alias("text")).where("text is not null")
    hashes = F.array_distinct(F.transform(F.filter(F.transform(F.split("text", "\n"), trimmed), lambda x: x != ""), lambda x: F.xxhash64(x)))
    pages_once = rows.select("host", F.xxhash64("text").alias("page"), hashes.alias("lines"))
    pages_once = pages_once.groupBy("host", "page").agg(F.first("lines").alias("lines"))
    total = pages_once.groupBy("host").agg(F.count("*").alias("total"))
    each = pages_once.select("host", F.explode("lines").alias("line")).groupBy("host", "line").agg(F.count("*").alias("n")).where(F.col("n") >= least_pages)
    return each.join(total, "host").where(F.col("n") > F.lit(ratio) * F.col("total")).groupBy("host").agg(F.collect_list("line").alias("lines"))


def in_cells(lines: Column) -> Column:
    """Hashes dealt to cells by their remainder, about four to a cell."""

    def dealt(cells: Column) -> Column:
        return F.transform(F.sequence(F.lit(0).cast("long"), cells - 1), lambda i: F.filter(lines, lambda x: F.pmod(x, cells) == i))

    return let(F.least(F.ceil(F.size(lines) / 4), F.lit(CELLS)).cast("long"), dealt)


def drop_boilerplate(pages: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """The rows with boilerplate lines taken out of the text, and two counts: n_lines, n_dropped."""
    key, bad = fresh(pages, "_host", "_bad")
    found = kept(boilerplate(pages, pages[host_col], pages[text_col], ratio, least_pages), "boilerplate").select(F.col("host").alias(key), F.col("lines").alias(bad))
    few = (found.agg(F.sum(F.size(bad))).first()[0] or 0) <= SMALL_LINES
    found = found.withColumn(bad, in_cells(F.col(bad)))
    if few:
        found = F.broadcast(found)
    rows = pages.withColumn(key, F.coalesce(pages[host_col].cast("string"), F.lit("\0"))).join(found, key, "left")
    lines = F.split(F.col(text_col), "\n")
    # each line is hashed once, and looked up in the one cell that can hold it
    hashed = F.transform(lines, lambda x: F.struct(x.alias("line"), F.xxhash64(trimmed(x)).alias("h")))
    own = F.filter(hashed, lambda x: ~F.array_contains(F.get(F.col(bad), F.pmod(x["h"], F.size(bad)).cast("int")), x["h"]))
    left = F.when(F.col(bad).isNull(), lines).otherwise(own["line"])
    n_lines, n_dropped, cut = fresh(pages, "n_lines", "n_dropped", "_left")
    out = rows.withColumn(cut, left)
    return out.select(
        *[F.array_join(F.col(cut), "\n").alias(c) if c == text_col else F.col(c) for c in pages.columns],
        F.coalesce(F.size(lines), F.lit(0)).cast("long").alias(n_lines),
        F.coalesce(F.size(lines) - F.size(cut), F.lit(0)).cast("long").alias(n_dropped),
    )
