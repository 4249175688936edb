"""Toxicity by subword-bag embeddings, averaged into a linear softmax.

A word's vector is the mean of the embeddings of its character n-grams (with marks for its
ends) and of the whole word, all hashed into buckets; a text's vector is the mean of its
words'.  Embeddings and softmax are trained jointly in numpy, with Adam on all sampled
documents at once.  A misspelling shares most n-grams, so an unseen one lies near the word.

Between embedding and softmax everything is linear, so a trained model scores a word once:
its mean bucket score.  Workers keep such scores in a bounded table.

Training rows are a sample, bounded by ``SAMPLE`` documents and ``SAMPLE_CHARS`` characters for
each label whatever the input's size, taken in the order of a hash of the document id from
labelled rows outside the held-out fold; whole texts are used, and a text that would exceed the
characters is passed over.  The sample's prior is put right by the counts of all labelled
training rows.

Defined results: null, empty and white-space texts score the bias alone; without training
rows of both labels every score is the share of toxic rows known (0.5 if none); null labels
are not learned from; a document with several labels is learned from once a label; repeated
rows give repeated results; other columns are not read.
"""

from __future__ import annotations

import itertools
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dupest.llm.bpe import chunks
from dupest.llm.shared import KnownWords, tidy

#: Documents labelled 1, and documents labelled 0, that training reads at most.
SAMPLE = (1500, 3000)
#: Characters of either, at most.
SAMPLE_CHARS = 12_000_000
BUCKETS = 1 << 19
GRAMS = (3, 4, 5, 6)
DIM, STEPS, RATE, DECAY, SCALE = 8, 150, 0.05, 0.1, 50.0
#: Buckets met fewer times than once for so many documents of the rarer label in the sample learn nothing.
SEEN_PER = 30
WORDS_AT_ONCE = 10_000
THRESHOLD = 0.3
#: Bytes of text scored at once (a longer text is scored alone).
TEXT_BYTES = 1_000_000
#: Words a worker keeps scores of (bounds its memory, not its results).
CACHED_WORDS = 500_000

_P = np.uint64(1_099_511_628_211)


def gram_buckets(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(word number, bucket) of every n-gram and of every whole word."""
    marked = [f"<{w}>" for w in words]
    sizes = np.fromiter(map(len, marked), np.int64, len(marked))
    codes = np.frombuffer("".join(marked).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    word = np.repeat(np.arange(len(words), dtype=np.int64), sizes)
    owners, buckets = [np.arange(len(words), dtype=np.int64)], [np.fromiter((zlib.crc32(w.encode("utf-8", "surrogatepass")) for w in words), np.uint64, len(words))]
    h = codes + np.uint64(7)
    for n in range(2, max(GRAMS) + 1):
        if len(codes) < n:
            break
        h = h[:-1] * _P ^ codes[n - 1 :]
        if n in GRAMS:
            inside = word[n - 1 :] == word[: len(word) - n + 1]
            owners.append(word[n - 1 :][inside])
            buckets.append(h[inside] * _P + np.uint64(n))
    b = np.concatenate(buckets)
    b ^= b >> np.uint64(29)
    b *= np.uint64(0x9E3779B97F4A7C15)
    return np.concatenate(owners), (b >> np.uint64(32)).astype(np.int64) % BUCKETS


def words_of(text: str | None) -> list[str]:
    return (text or "").lower().split()


@dataclass
class Model:
    """What scoring needs: a score of each bucket (embedding times softmax weights) and the bias."""

    bucket: np.ndarray
    bias: float

    def word_scores(self, words: list[str], at_once: int = 5000) -> np.ndarray:
        """Mean scores of words' buckets, some words at a time, since their n-grams are many."""
        out = np.zeros(len(words))
        for a in range(0, len(words), at_once):
            owner, bucket = gram_buckets(words[a : a + at_once])
            n = np.bincount(owner)
            out[a : a + at_once] = np.bincount(owner, self.bucket[bucket], len(n)) / n
        return out


def least_seen(labels: np.ndarray) -> int:
    """The floor follows the rarer label: 50 on a full sample, 1 (none) below 60 documents of it."""
    return max(1, int(min(labels.sum(), len(labels) - labels.sum())) // SEEN_PER)


def train(texts: list[str], labels: np.ndarray, prior: float, seed: int = 5, steps: int = STEPS) -> Model:
    """Joint training of embeddings and softmax; ``prior`` is the share of label 1 among all training rows."""
    labels = np.asarray(labels, float)
    share = labels.mean() if len(labels) else 0.0
    prior = min(max(prior, 1e-4), 1 - 1e-4)
    if not 0 < share < 1:
        return Model(np.zeros(BUCKETS, np.float32), float(np.log(prior / (1 - prior))))
    number: dict[str, int] = {}
    # documents x words: shares; words x buckets: means; both as coordinates, a document at a time
    doc, word, times, part = [], [], [], []
    for i, text in enumerate(texts):
        w, n = np.unique(np.fromiter((number.setdefault(x, len(number)) for x in words_of(text)), np.int64), return_counts=True)
        doc.append(np.full(len(w), i, np.int32))
        word.append(w.astype(np.int32))
        times.append(n.astype(np.int32))
        part.append(n / max(1, n.sum()))
    doc, word, times, part = (np.concatenate(x) for x in (doc, word, times, part))
    names = list(number)
    often = np.bincount(word, times, len(names))
    del times
    # n-grams are made twice, some words at a time, so that only those in use are ever held
    seen, parts = np.zeros(BUCKETS), []
    for a in range(0, len(names), WORDS_AT_ONCE):
        owner, bucket = gram_buckets(names[a : a + WORDS_AT_ONCE])
        seen += np.bincount(bucket, often[a + owner], BUCKETS)
    used = np.flatnonzero(seen >= least_seen(labels))
    place = np.full(BUCKETS, -1)
    place[used] = np.arange(len(used))
    for a in range(0, len(names), WORDS_AT_ONCE):
        owner, bucket = gram_buckets(names[a : a + WORDS_AT_ONCE])
        size = np.bincount(owner)
        own = place[bucket]
        parts.append((slice(a, a + len(size)), owner[own >= 0].astype(np.int32), own[own >= 0].astype(np.int32), SCALE / size))
    n_words = len(names)
    del names, number

    def to_words(of_bucket: np.ndarray) -> np.ndarray:
        out = np.empty(n_words)
        for where, owner, bucket, weight in parts:
            out[where] = np.bincount(owner, of_bucket[bucket], len(weight)) * weight
        return out

    def to_buckets(of_word: np.ndarray) -> np.ndarray:
        out = np.zeros(len(used))
        for where, owner, bucket, weight in parts:
            out += np.bincount(bucket, (of_word[where] * weight)[owner], len(used))
        return out

    rng = np.random.default_rng(seed)
    emb, out, bias = rng.uniform(-1, 1, (len(used), DIM)) / DIM, rng.normal(0, 0.1, (DIM, 2)), np.zeros(2)
    state = [[np.zeros_like(x), np.zeros_like(x)] for x in (emb, out, bias)]
    for step in range(1, steps + 1):
        # two classes: what the loss sees, and what flows back, is the difference of the two
        side = out[:, 1] - out[:, 0]
        logit = np.bincount(doc, to_words(emb @ side)[word] * part, len(texts)) + bias[1] - bias[0]
        delta = (1 / (1 + np.exp(-np.clip(logit, -500, 500))) - labels) / len(texts)
        of_bucket = to_buckets(np.bincount(word, delta[doc] * part, n_words))
        pull = emb.T @ of_bucket
        grads = [(out, np.c_[-pull, pull] + DECAY * out, state[1]), (bias, np.array([-delta.sum(), delta.sum()]), state[2])]
        # the embeddings some rows at a time, so that no second table of them is made
        cuts = [slice(a, a + WORDS_AT_ONCE) for a in range(0, len(used), WORDS_AT_ONCE)]
        rows = ((emb[c], np.outer(of_bucket[c], side) + DECAY * emb[c] / len(used), [x[c] for x in state[0]]) for c in cuts)
        for x, g, (m, v) in itertools.chain(rows, grads):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            x -= RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    scored = emb @ out
    full = np.zeros(BUCKETS, np.float32)
    full[used] = SCALE * (scored[:, 1] - scored[:, 0])
    shift = np.log(prior / (1 - prior)) - np.log(share / (1 - share))
    return Model(full, float(bias[1] - bias[0] + shift))


def held_out(doc_id: Column) -> Column:
    """The fold that is never learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def sampled(docs: DataFrame, labels: DataFrame, sample: tuple[int, int] = SAMPLE, chars: int = SAMPLE_CHARS, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> tuple[list[str], np.ndarray, float]:
    """Texts and labels of the bounded sample, and the share of label 1 among all training rows."""
    rows = labels.select(labels["doc_id"].alias("id"), labels[label_col].alias("label")).where("id is not null and label in (0, 1)").where(~held_out(F.col("id")))
    known = {r["label"]: r["n"] for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
    order = (F.xxhash64(F.col("id").cast("string"), F.lit("toxicity")), F.col("id"))
    picked = rows.where("label = 1").orderBy(*order).limit(sample[0]).unionAll(rows.where("label = 0").orderBy(*order).limit(sample[1]))
    found = docs.select(docs[id_col].alias("id"), docs[text_col].alias("text")).join(F.broadcast(picked), "id")
    found = found.groupBy("label", "id").agg(F.min("text").alias("text"))  # rows that share an id are one document
    # of a label's texts, in the sample's order, those that fit into the characters: a window over the bounded sample alone
    size = F.length(F.coalesce("text", F.lit("")))
    w = Window.partitionBy("label").orderBy(F.xxhash64(F.col("id").cast("string"), F.lit("toxicity")), "id").rowsBetween(Window.unboundedPreceding, 0)
    found = found.where(size <= chars // 2).withColumn("so_far", F.sum(size).over(w)).where(F.col("so_far") <= chars)
    found = found.select("label", "id", "text").toPandas().sort_values(["label", "id"], kind="stable")
    prior = known.get(1, 0) / max(1, sum(known.values())) if known else 0.5
    return [t or "" for t in found["text"]], found["label"].to_numpy(), prior


def fit(docs: DataFrame, labels: DataFrame, **options) -> Model:
    """Train on the bounded sample."""
    return train(*sampled(docs, labels, **options))


class Scorer:
    """Scores texts by a model; words' scores are kept in a bounded table."""

    def __init__(self, model: Model) -> None:
        self.model, self.known, self.scores = model, KnownWords(CACHED_WORDS), np.zeros(0)

    def __call__(self, texts: pa.Array) -> np.ndarray:
        """Scores of texts.  Arrow cuts the words and numbers them, so that only distinct ones are looked up."""
        words = pc.utf8_split_whitespace(pc.fill_null(texts, ""))
        coded = words.flatten().dictionary_encode()
        rows, new = self.known.rows(coded.dictionary)
        if len(new):
            self.scores = np.r_[self.scores, self.model.word_scores([w.lower() for w in new.to_pylist()])]
        at = coded.indices.to_numpy(zero_copy_only=False)
        real = pc.greater(pc.binary_length(coded.dictionary), 0).to_numpy(zero_copy_only=False)  # beside outer white space there are empty words
        text = np.repeat(np.arange(len(texts)), words.value_lengths().to_numpy(zero_copy_only=False))
        sums, n = (np.bincount(text, x[at], len(texts)) for x in (np.where(real, self.scores[rows], 0.0), real))
        if len(self.known) > CACHED_WORDS:
            self.scores = self.scores[self.known.trim()]
        return 1 / (1 + np.exp(-np.clip(self.model.bias + sums / np.maximum(n, 1), -500, 500)))


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for batch in batches:
            for a, texts in chunks(batch.column(1), TEXT_BYTES):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, len(texts)), pa.array(scorer(texts))], ["doc_id", "score"])

    kind = dict(docs.dtypes)[id_col]
    return docs.select(docs[id_col], docs[text_col]).mapInArrow(lambda batches: tidy(run(batches)), f"doc_id {kind}, score double")


def judge(docs: DataFrame, labels: DataFrame, **columns) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted."""
    out = score(docs, fit(docs, labels, **columns))
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", F.when(F.col("score") >= THRESHOLD, 1).otherwise(0).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows whose text is not predicted toxic, judged in one pass over whole rows."""
    model = fit(docs, labels, id_col=id_col, text_col=text_col)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for batch in batches:
            for a, texts in chunks(batch.column(place), TEXT_BYTES):
                yield batch.slice(a, len(texts)).filter(pa.array(scorer(texts) < THRESHOLD))

    return docs.mapInArrow(lambda batches: tidy(run(batches)), docs.schema)
