"""Near-duplicate documents by MinHash with tensored banding.

Plan
----
1. Words are runs of anything but ASCII white space, A-Z lower-cased.  A document's set is
   its distinct ``k``-word shingles (with fewer words, the whole sequence as one).  Documents
   of equal sets form a class; only a class's smallest document id goes on.
2. Tensored banding: two collections of ``m`` half keys (``half`` minhashes each) are
   computed, and every pair (i, j) of one half of each is a table key: ``m * m`` tables of
   ``2 * half`` minhashes from ``2 * m * half`` hash values instead of ``2 * m * m * half``.
   A pair of similarity s is missed with probability at most ``2 * (1 - s**half) ** m``
   (3.4e-6 at s = 0.85 with half=3, m=14).  Half keys of one owner make no table key.
3. Star rounds: in every bucket of a table the smallest (then the largest) id is paired with
   the others, so a bucket of n makes n - 1 pairs; pairs whose sizes cannot reach the
   threshold go at once, and the rest are confirmed on the full sets.
4. Rest: in buckets that still hold several components, members of different components that
   were not compared yet are paired and confirmed.  Links inside a component change nothing,
   so no component is lost although copies are not expanded into all pairs.  An exact bound
   drops pairs inside the join: the bits in which two parity maps differ are never more than
   the shingles that the sets do not share.  Members of buckets with over ``HEAVY_BUCKET``
   such ids (texts that share a long passage but not enough) are not paired within the bucket:
   they are joined on their rarest shingles, so many of each set that two sets of enough
   similarity share one of them; what the passage has in common is never joined on.
5. Components by alternating large and small stars; each round is written to the shared
   folder.

Hot keys (the centre of a star, a bucket of very many ids) are dealt to several tasks.

Defined results: null, empty and white-space texts have no set and are linked with nothing;
rows with a null id are linked with nothing (null component, kept); rows that share an id
count as one document; ties go to the smallest id; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.llm.bpe import chunks
from dupest.llm.shared import small, spread_join, tidy
from dupest.sources.storage import kept

#: Bytes of text whose words are hashed at once (a longer text is handled alone).
TEXT_BYTES = 1_000_000
#: Shingles hashed at once.
BLOCK = 8192
#: Bits of a parity map.
PARITY_BITS = 512
#: Ids of one bucket that are paired there at most; more are joined on their rarest shingles.
HEAVY_BUCKET = 256
#: Slots in which shingles are counted to tell rare ones from frequent ones.
SLOTS = 1 << 16

_M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all texts in one array, and where each text's words end; each distinct word is hashed once."""
    words = pc.ascii_split_whitespace(pc.ascii_lower(texts))
    coded = words.flatten().dictionary_encode()
    names = coded.dictionary.cast(pa.binary()).to_pylist()
    at = coded.indices.to_numpy(zero_copy_only=False)
    real = np.fromiter(map(bool, names), bool, len(names))[at]  # beside outer white space there are empty words
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, names), np.uint64, len(names))
    ends = np.cumsum(words.value_lengths().to_numpy(zero_copy_only=False))
    return hashes[at[real]], np.r_[0, np.cumsum(real)][ends]


def mixed(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of ``k`` words."""
    n = len(words) - k + 1
    out = words[:n].copy()
    for j in range(1, k):
        out *= _M1
        out ^= out >> np.uint64(29)
        out += words[j : n + j]
    out *= _M2
    out ^= out >> np.uint64(32)
    out *= _M1
    return out


def shingle_sets_of(texts: pa.Array, k: int) -> Iterator[np.ndarray]:
    """Of each text, the sorted distinct 64-bit hashes of its k-word shingles."""
    words, ends = word_hashes(texts)
    runs = mixed(words, k) if len(words) >= k else words[:0]
    begin = 0
    for end in ends.tolist():
        n = end - begin
        yield np.unique(runs[begin : end - k + 1] if n >= k else mixed(words[begin:end], n) if n else words[:0])
        begin = end


def half_keys(shingles: np.ndarray, m: int, half: int) -> np.ndarray:
    """``2 * m`` keys, each of ``half`` minhashes and of its own place; the last bit tells the collection."""
    n = 2 * m * half
    rng = np.random.default_rng(20_011)
    flip, times = rng.integers(0, 1 << 64, (2, n), np.uint64)
    times |= np.uint64(1)
    least = np.full(n, np.iinfo(np.uint64).max)
    for a in range(0, len(shingles), BLOCK):
        v = shingles[a : a + BLOCK, None] ^ flip
        v *= times
        v ^= v >> np.uint64(31)
        v *= _M2
        np.minimum(least, v.min(axis=0), out=least)
    key = np.arange(1, 2 * m + 1, dtype=np.uint64) * _M1
    for part in least.reshape(2 * m, half).T:
        key ^= part
        key *= _M2
        key ^= key >> np.uint64(30)
    return key >> np.uint64(1) << np.uint64(1) | np.repeat(np.arange(2, dtype=np.uint64), m)


def parity_map(shingles: np.ndarray) -> np.ndarray:
    """For each slot of the hash space, whether an odd number of the set's shingles falls in it."""
    odd = np.bincount((shingles >> np.uint64(64 - 9)).astype(np.int64), minlength=PARITY_BITS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def sketches(docs: DataFrame, k: int, m: int, half: int) -> DataFrame:
    """doc_id, n_shingles, class (128-bit hash of the set; null without a set), half keys, parity map."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, texts in chunks(batch.column(1), TEXT_BYTES):
                sizes, classes, keys, bits = [], [], [], []
                for s in shingle_sets_of(texts, k):
                    sizes.append(len(s))
                    classes.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None)
                    keys.append(half_keys(s, m, half).view(np.int64).tolist() if len(s) else None)
                    bits.append(parity_map(s).tolist())
                cols = [batch.column(0).slice(a, len(texts)), pa.array(sizes, pa.int64()), pa.array(classes, pa.binary()), *(pa.array(x, pa.list_(pa.int64())) for x in (keys, bits))]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_shingles", "class", "halves", "bits"])

    return docs.mapInArrow(lambda batches: tidy(run(batches)), "doc_id long, n_shingles long, class binary, halves array<long>, bits array<long>")


def shingle_sets(docs: DataFrame, k: int) -> DataFrame:
    """id, shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, texts in chunks(batch.column(1), TEXT_BYTES):
                sets = [s.view(np.int64) for s in shingle_sets_of(texts, k)]
                ends = np.r_[0, np.cumsum([len(s) for s in sets])].astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, len(texts)), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets)))], ["id", "shingles"])

    return docs.mapInArrow(lambda batches: tidy(run(batches)), "id long, shingles array<long>")


def buckets(reps: DataFrame) -> DataFrame:
    """key, id of all tables: the pairs of an id's half keys of either collection, as far as another id has the half key too."""
    halves = reps.select("id", F.explode("halves").alias("h"))
    shared = halves.groupBy("h").agg(F.count("*").alias("c")).where("c > 1").select("h")
    own = halves.join(shared, "h").groupBy("id").agg(F.collect_list("h").alias("h"))
    one, two = F.filter("h", lambda x: x.bitwiseAND(F.lit(1)) == 0), F.filter("h", lambda x: x.bitwiseAND(F.lit(1)) == 1)
    return own.select("id", two.alias("b"), F.explode(one).alias("a")).select("id", "a", F.explode("b").alias("b")).select(F.xxhash64("a", "b").alias("key"), "id")


def sets_of(ids: DataFrame, docs: DataFrame, k: int) -> DataFrame:
    """id, shingles of the documents with these ids."""
    ids = small(kept(ids.distinct(), "ids"))
    return kept(shingle_sets(docs.join(ids, docs["doc_id"] == ids["id"], "left_semi").select("doc_id", "text"), k), "sets")


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (u, v) whose full sets reach the threshold."""
    one, two = sets.select(F.col("id").alias("u"), F.col("shingles").alias("x")), sets.select(F.col("id").alias("v"), F.col("shingles").alias("y"))
    both = F.size(F.array_intersect("x", "y"))
    of_u, of_v = (kept(pairs.groupBy(c).agg(F.count("*").alias("c")).where("c > 1"), "counts") for c in ("u", "v"))
    side = spread_join(spread_join(pairs, one, "u", "v", of_u), two, "v", "u", of_v)
    return side.where(100 * both >= percent * (F.size("x") + F.size("y") - both)).select("u", "v").distinct()


def by_rarest(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (u, v) of different components that share one of their rarest shingles and may be similar enough.

    In any one order of all shingles, two sets that share a part t of either have one of their
    first ``n - ceil(t * n) + 1`` in common.  The order here is by the count of a shingle's slot.
    """
    rows = kept(members.join(sets, "id").where("n > 0"), "members")
    counts = {r["slot"]: r["c"] for r in rows.select(F.explode("shingles").alias("s")).groupBy(F.col("s").bitwiseAND(F.lit(SLOTS - 1)).alias("slot")).agg(F.count("*").alias("c")).collect()}
    often = F.split(F.lit(",".join(str(counts.get(i, 0)) for i in range(SLOTS))), ",").cast("array<bigint>")
    ordered = F.array_sort(F.transform("shingles", lambda s: F.struct(F.get(F.col("often"), s.bitwiseAND(F.lit(SLOTS - 1)).cast("int")).alias("c"), s.alias("s"))))
    first = F.col("n") - F.ceil(F.col("n") * percent / 100) + 1
    each = rows.withColumn("often", often).select("id", "n", "component", "bits", F.explode(F.slice(ordered, F.lit(1), first.cast("int"))["s"]).alias("s"))
    a, b = each.alias("a"), each.alias("b")
    return linkable(a.join(b, (F.col("a.s") == F.col("b.s")) & across(percent)))


def unlike(a: str, b: str) -> Column:
    """Shingles that two sets do not share, at least: the bits in which their parity maps differ."""
    return sum((F.bit_count(F.col(f"{a}.bits")[i].bitwiseXOR(F.col(f"{b}.bits")[i])) for i in range(PARITY_BITS // 64)), F.lit(0))


def across(percent: int) -> Column:
    """Whether rows a and b, in this order, are of different components and may be similar enough."""
    may_link = (100 + percent) * unlike("a", "b") <= (100 - percent) * (F.col("a.n") + F.col("b.n"))
    return (F.col("a.id") < F.col("b.id")) & (F.col("a.component") != F.col("b.component")) & may_link


def linkable(both: DataFrame) -> DataFrame:
    return both.select(F.col("a.id").alias("u"), F.col("b.id").alias("v")).distinct()


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """id, component (smallest id reachable) of all ids that have an edge (u, v)."""

    def star(e: DataFrame, large: bool) -> DataFrame:
        if large:  # every node ties its larger neighbours to the smallest around it
            both = e.select("u", "v").unionAll(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
            least = kept(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count("*").alias("c")), "least")
            return spread_join(both.where("v > u"), least.drop("c"), "u", "v", least).select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        down = e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        least = kept(down.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("c")), "least")
        return spread_join(down, least.drop("c"), "u", "v", least).where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionAll(least.select("u", F.col("m").alias("v"))).distinct()

    e, before = kept(edges.where("u <> v").select("u", "v"), "edges"), None
    for _ in range(most_rounds):
        e = kept(star(kept(star(e, True), "edges"), False), "edges")
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError("components did not settle")
    return e.select(F.col("u").alias("id"), F.col("v").alias("component")).unionAll(e.select(F.col("v").alias("id"), F.col("v").alias("component"))).groupBy("id").agg(F.min("component").alias("component"))


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, m: int = 14, half: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept (the smallest id of its component)."""
    docs = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))
    sketch = kept(sketches(docs, k, m, half), "sketches")
    known = sketch.where("class is not null and doc_id is not null")
    reps = kept(known.groupBy("class").agg(F.min("doc_id").alias("id"), F.first("n_shingles").alias("n"), F.first("halves").alias("halves"), F.first("bits").alias("bits")), "classes")
    sizes = reps.select("id", "n")
    bucket = kept(buckets(reps), "buckets")

    def stars(rows: DataFrame, pick) -> DataFrame:
        """Pairs of each bucket's lead with its other ids, as far as sizes allow a link."""
        lead = kept(rows.groupBy("key").agg(pick("id").alias("lead"), F.count("*").alias("c")).where("c > 1"), "leads")
        sized = lead.select("key", "lead").join(sizes.select(F.col("id").alias("lead"), F.col("n").alias("m")), "lead")
        pairs = spread_join(rows.select("key", "id"), sized, "key", "id", lead).where("id <> lead").select("id", "lead", "m").distinct().join(sizes, "id")
        pairs = pairs.where(F.least("n", "m") * 100 >= F.greatest("n", "m") * percent)
        return pairs.select(F.least("id", "lead").alias("u"), F.greatest("id", "lead").alias("v")).distinct()

    def several(rows: DataFrame, comp: DataFrame) -> DataFrame:
        """Bucket rows with their component, of buckets that hold several components; ``c``: ids of the bucket."""
        known = rows.join(comp, "id", "left").withColumn("component", F.coalesce("component", "id"))
        every = kept(known.groupBy("key").agg(F.min("component").alias("x"), F.max("component").alias("y"), F.count("*").alias("c")).where("x <> y"), "keys")
        return kept(spread_join(known, every.select("key", F.col("c").alias("members")), "key", "id", every), "mixed")

    tried = kept(stars(bucket, F.min), "pairs")
    edges = kept(confirmed(tried, sets_of(tried.select(F.explode(F.array("u", "v")).alias("id")), docs, k), percent), "links")
    comp = kept(components(edges), "components")
    rest = several(bucket, comp)
    if not rest.isEmpty():
        sets = sets_of(rest.select("id"), docs, k)
        second = kept(stars(rest, F.max).join(tried, ["u", "v"], "left_anti"), "pairs")
        if not second.isEmpty():
            edges = kept(edges.unionAll(confirmed(second, sets, percent)), "links")
            tried = tried.unionAll(second)
            comp = kept(components(edges), "components")
            rest = several(rest.select("key", "id"), comp)
        light = rest.where(F.col("members") <= HEAVY_BUCKET).join(reps.select("id", "n", "bits"), "id")
        a, b = light.alias("a"), light.alias("b")
        third = linkable(a.join(b, (F.col("a.key") == F.col("b.key")) & across(percent)))
        heavy = rest.where(F.col("members") > HEAVY_BUCKET)
        if not heavy.isEmpty():
            third = third.unionAll(by_rarest(heavy.select("id", "component").distinct().join(reps.select("id", "n", "bits"), "id"), sets, percent)).distinct()
        third = kept(third.join(tried, ["u", "v"], "left_anti"), "pairs")
        if not third.isEmpty():
            comp = kept(components(edges.unionAll(confirmed(third, sets, percent))), "components")
    class_comp = reps.join(comp, "id", "left").select("class", F.coalesce("component", "id").alias("component_id"))
    out = sketch.select("doc_id", "n_shingles", "class").join(class_comp, "class", "left")
    out = out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
