"""Benchmark decontamination by spaced-seed hashing, with DataFrame functions alone.

Texts become tokens (runs of letters and digits, lower case).  A mask of ones and zeros is
laid on every position of a document and of a benchmark item; the tokens under its ones are
hashed, those under its zeros may differ.  Hashes that a document and an item share are
hits.  Around a hit the two are laid side by side without gaps, and the overlap counts if
some ``WINDOW`` neighbouring tokens (the whole item where it is shorter), agree in
``LEAST_SHARE`` of their places.

The masks hit every window that the rule accepts, so nothing is lost by them; items of fewer
than seven tokens have masks of their own, which are laid on documents only if the benchmark
has such items.

Scale: documents are read once and never joined back.  A bit filter (about 32 bits for each
hash of the benchmark, ``MOST_BITS`` at most) drops nearly all positions inside the row.  Every
mask has two neighbouring ones, so a position is first tested by its pair of tokens, and only
positions whose pair occurs in the benchmark are hashed under the masks.  What is left
leaves the row, each with the few token hashes around it that the check needs, and is joined
to the benchmark by an equi-join, broadcast only by Spark's own size check.  A benchmark beyond
the filter's bound lets more positions through; the result stays the same.

Defined results: null and empty texts overlap nothing; rows with a null id are left out; rows
that share an id count as one document; repeated items are reported by their id once; other
columns are not read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.llm.shared import let, without_ids

#: Masks; a one is a token that must agree.  Together they hit every window that the
#: rule accepts, of any item of seven tokens or more, wherever its disagreeing places are (tested by enumeration).
MASKS = ("1100101", "11011", "11010001", "101011")
#: Masks of items of one to six tokens, which hit all that the rule accepts of them.
SHORT_MASKS = {1: ("1",), 2: ("11",), 3: ("111",), 4: ("111", "1101", "1011"), 5: ("111", "1101", "1011"), 6: ("111", "1101", "1011")}
#: Neighbouring tokens that are compared around a hit, and the share of them that must agree.
WINDOW, LEAST_SHARE = 13, 0.75
#: Tokens carried on each side of a hit.
AROUND = 12
#: Bits of the filter: at least, for each hash of the benchmark, and at most (1 MB).
LEAST_BITS, BITS_PER_HASH, MOST_BITS = 1 << 20, 32, 1 << 23

HIT = "array<struct<h:bigint,lead:int,near:array<bigint>>>"


def tokens(text: Column) -> Column:
    """64-bit hashes of a text's tokens."""
    return F.transform(F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), ""), lambda w: F.xxhash64(w))


def pair_hash(t: Column, i: Column) -> Column:
    return F.xxhash64(F.get(t, i), F.get(t, i + 1))


def mask_hash(t: Column, mask: str, start: Column) -> Column:
    """Hash of the tokens under a mask's ones; the mask itself is part of it."""
    return F.xxhash64(F.lit(int("1" + mask, 2)), *[F.get(t, start + k) for k, c in enumerate(mask) if c == "1"])


def _hit(t: Column, mask: str, start: Column) -> Column:
    lead = F.least(start, F.lit(AROUND))
    return F.struct(mask_hash(t, mask, start).alias("h"), lead.alias("lead"), F.slice(t, start - lead + 1, lead + len(mask) + AROUND).alias("near"))


def _anchor(mask: str) -> int:
    """Where a mask's two neighbouring ones are."""
    return max(mask.find("11"), 0)


def _under(t: Column, mask: str, pairs: Column) -> Column:
    """Starts of a mask whose anchor is at one of ``pairs`` and which lie inside the text."""
    starts = F.transform(pairs, lambda i: i - _anchor(mask))
    return F.filter(starts, lambda s: (s >= 0) & (s + len(mask) <= F.size(t)))


def _hits(t: Column, masks: tuple[str, ...], starts_of) -> Column:
    def one(mask: str) -> Column:
        return F.transform(starts_of(mask), lambda s: _hit(t, mask, s))

    return F.concat(*[one(m) for m in masks])


def item_hits(items: DataFrame) -> DataFrame:
    """item_id, n_item, h, item_lead, item_near: the masks that an item's length asks for, at every place."""
    t = F.col("t")
    every = F.sequence(F.lit(0), F.greatest(F.size(t) - 1, F.lit(0)))

    def starts(mask: str) -> Column:
        return F.filter(every, lambda s: s + len(mask) <= F.size(t))

    cases = F.when(F.size(t) >= 7, _hits(t, MASKS, starts))
    for n, masks in SHORT_MASKS.items():
        cases = cases.when(F.size(t) == n, _hits(t, masks, starts))
    rows = items.select("item_id", F.size(t).alias("n_item"), "t", F.explode(cases).alias("s"))
    return rows.select("item_id", "n_item", "s.h", F.col("s.lead").alias("item_lead"), F.col("s.near").alias("item_near"))


def bit_filter(hashes: DataFrame):
    """A constant array of longs that holds a bit for each hash, and a test on it.

    What comes to the driver is ``MOST_BITS`` bits at most, whatever the benchmark's size.
    """
    n = hashes.count()
    size = min(MOST_BITS, max(LEAST_BITS, 1 << (BITS_PER_HASH * n).bit_length()))
    places = hashes.select(F.col("h").bitwiseAND(F.lit(size - 1)).alias("p"))
    rows = places.groupBy(F.shiftright("p", 6).cast("int").alias("at")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("p").bitwiseAND(F.lit(63)).cast("int"))).alias("bits")).collect()
    cells = ["0"] * (size >> 6)
    for row in rows:
        cells[row["at"]] = str(row["bits"])
    table = F.split(F.lit(",".join(cells)), ",").cast("array<bigint>")  # folded into a constant by the optimizer

    def may(cells: Column, h: Column) -> Column:
        p = h.bitwiseAND(F.lit(size - 1))
        return F.getbit(F.get(cells, F.shiftright(p, 6).cast("int")), p.bitwiseAND(F.lit(63)).cast("int")) == 1

    return table, may


def doc_hits(text: Column, masks: tuple[str, ...], table: Column, may) -> Column:
    """Array of (h, lead, near) of a document: mask hash, tokens before the hit, and the tokens around it."""

    def of(cells: Column, t: Column) -> Column:
        at = F.sequence(F.lit(0), F.greatest(F.size(t) - 1, F.lit(0)))

        def tested(pairs: Column) -> Column:
            def starts(mask: str) -> Column:
                own = at if mask == "1" else _under(t, mask, pairs)
                return F.filter(own, lambda s: may(cells, mask_hash(t, mask, s)))

            return _hits(t, masks, starts)

        return F.when(F.size(t) > 0, let(F.filter(at, lambda i: may(cells, pair_hash(t, i))), tested)).otherwise(F.array().cast(HIT))

    return let(table, lambda cells: let(tokens(text), lambda t: of(cells, t)))


def overlaps(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """One row per document and benchmark item that overlap: doc_id, item_id, n_agree (most agreeing places around a hit), of."""
    items = benchmark.select(benchmark[item_col].alias("item_id"), tokens(benchmark[item_text_col]).alias("t")).where("item_id is not null")
    item = item_hits(items)
    places = F.sequence(F.lit(0), F.greatest(F.size("t") - 2, F.lit(0)))
    pairs = items.select(F.explode(F.transform(places, lambda i: pair_hash(F.col("t"), i))).alias("h"))
    table, may = bit_filter(item.select("h").unionAll(pairs))
    lengths = {r["n"] for r in items.select(F.least(F.size("t"), F.lit(7)).alias("n")).distinct().collect()}  # eight at most
    masks = tuple(dict.fromkeys(reduce(lambda a, n: a + SHORT_MASKS.get(n, ()), sorted(lengths), MASKS if 7 in lengths else ())))
    if not masks:
        masks = MASKS
    hits = docs.select(docs[id_col].alias("doc_id"), F.explode(doc_hits(docs[text_col], masks, table, may)).alias("s")).where("doc_id is not null")
    both = hits.select("doc_id", "s.h", F.col("s.lead").alias("doc_lead"), F.col("s.near").alias("doc_near")).join(item, "h")
    # side by side: both begin ``head`` tokens before the hit
    head = F.least("doc_lead", "item_lead")
    length = F.least(F.size("doc_near") - F.col("doc_lead"), F.size("item_near") - F.col("item_lead")) + head
    window = F.least(F.col("n_item"), F.lit(WINDOW))
    agree = F.transform(F.sequence(F.lit(0), length - 1), lambda k: F.when(F.get("doc_near", F.col("doc_lead") - head + k) == F.get("item_near", F.col("item_lead") - head + k), 1).otherwise(0))
    side = both.select("doc_id", "item_id", window.alias("of"), agree.alias("agree")).where(F.size("agree") >= F.col("of"))
    best = F.array_max(F.transform(F.sequence(F.lit(1), F.size("agree") - F.col("of") + 1), lambda a: F.aggregate(F.slice(F.col("agree"), a, F.col("of")), F.lit(0), lambda x, y: x + y)))
    found = side.select("doc_id", "item_id", "of", best.alias("n_agree")).where(F.col("n_agree") >= F.lit(LEAST_SHARE) * F.col("of"))
    return found.groupBy("doc_id", "item_id").agg(F.max("n_agree").cast("long").alias("n_agree"), F.max("of").cast("long").alias("of"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of documents that overlap no benchmark item; rows without an id stay."""
    return without_ids(docs, id_col, overlaps(docs, benchmark, id_col, text_col).select(F.col("doc_id").alias(id_col)))
