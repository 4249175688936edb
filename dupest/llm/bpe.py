"""Byte-pair encoding and decoding of whole texts by batched numpy merge rounds.

The vocabulary file (JSON of the public ``tokenizers`` library: NFC, lower case,
white space dropped, byte-level symbols with an end-of-word mark) is a parameter
and is read where it lies.

How a batch is encoded
----------------------
* No piece or merge reaches over white space, so texts are cut there first, by Arrow, and
  words are numbered by Arrow's dictionary encoding: Python sees a batch's distinct words
  only.  Each is encoded once or found in a bounded table that a task keeps between
  batches.
* New words are cut into pieces (contraction ends, letter runs, single digits, runs of
  other symbols).  The symbols of all new pieces lie in one flat array.  In each round every piece
  takes the adjacent pair of lowest rank, found by binary search of the pair's key
  in the sorted keys of the merge table, and joins all its occurrences from left to
  right.  Ranks are looked up anew only beside a join.  Pieces without a pair that
  can be joined leave the array.

Defined results: null and empty texts have no tokens; special-token strings in a
text become their ids, as the library does; very long texts and pieces are encoded
whole.
"""

from __future__ import annotations

import hashlib
import json
import re
import sys
import unicodedata
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from dupest.llm.shared import KnownWords, tidy

#: Words, and ids of words, that a task keeps between batches (bounds its memory, not its results).
CACHED_WORDS = 500_000
CACHED_IDS = 4_000_000
#: Words encoded at once (bounds memory).
WORDS_AT_ONCE = 20_000
#: Bytes of text handled at once (a longer text is handled alone).
CHUNK_BYTES = 2_000_000

NONE = np.int64(1 << 62)
#: Endings that form a piece of their own.
CONTRACTIONS = ("'s", "'t", "'re", "'ve", "'m", "'ll", "'d")
#: White space of the pattern language.
SPACES = "\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"


def _byte_symbols() -> list[str]:
    """Printable stand-ins of the 256 bytes: printable Latin-1 bytes stay, others follow from 256."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b if b in plain else spare))
        spare += b not in plain
    return out


@lru_cache(1)
def _patterns() -> tuple[re.Pattern, re.Pattern]:
    """The piece pattern for ASCII and for any text; classes come from the Unicode categories."""

    def ranges(first: str) -> str:
        out, start, last = [], None, None
        for c in range(sys.maxunicode + 2):
            is_in = c <= sys.maxunicode and unicodedata.category(chr(c))[0] == first
            if is_in and start is None:
                start = c
            elif not is_in and start is not None:
                out.append(f"\\U{start:08x}-\\U{c - 1:08x}")
                start = None
        return "".join(out)

    heads = "|".join(CONTRACTIONS)
    letters, numbers = ranges("L"), ranges("N")
    return (
        re.compile(rf"{heads}|[a-z]+|[0-9]|[^{SPACES}a-z0-9]+"),
        re.compile(rf"{heads}|[{letters}]+|[{numbers}]|[^{SPACES}{letters}{numbers}]+"),
    )


def plainer(texts: pa.Array) -> pa.Array:
    """Texts of the same ids with fewer distinct words: A-Z in lower case, marks after a word set apart from it.

    A letter or digit and a mark never share a piece (save the one capital that becomes a letter
    and a combining dot).  Texts that may hold a special token, which is matched before letters
    are lowered, or a combining character, which may join a small letter alone, keep their capitals.
    """
    texts = pc.if_else(pc.match_substring_regex(texts, r"<\||\p{M}"), texts, pc.ascii_lower(texts))
    return pc.replace_substring_regex(texts, r"([^\P{L}\x{130}]|\p{N})([.,;:!?%&*#$)]+)(\s|$)", r"\1 \2\3")


class WordTable:
    """Ids of words: an unknown word is encoded, then found while the table keeps it.

    ``encode`` takes words and returns their ids in one array and where each word begins.
    """

    def __init__(self, encode, most_words: int | None = None, most_ids: int | None = None) -> None:
        self.encode, self.most_ids = encode, most_ids or CACHED_IDS
        self.known = KnownWords(most_words or CACHED_WORDS)
        self.flat, self.ends = np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def gather(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words in these rows, one after the other, and where each begins."""
        begin, count = self.ends[:-1][rows], np.diff(self.ends)[rows]
        ends = np.r_[0, np.cumsum(count)]
        return self.flat[np.repeat(begin - ends[:-1], count) + np.arange(ends[-1])], ends

    def ids_of(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts (none null), and where each text begins."""
        words = pc.ascii_split_whitespace(plainer(texts))
        coded = words.flatten().dictionary_encode()
        rows, new = self.known.rows(coded.dictionary)
        for a in range(0, len(new), WORDS_AT_ONCE):
            flat, ends = self.encode(new.slice(a, WORDS_AT_ONCE).to_pylist())
            self.flat = np.concatenate([self.flat, flat])
            self.ends = np.concatenate([self.ends, self.ends[-1] + ends[1:]])
        ids, ends = self.gather(rows[coded.indices.to_numpy(zero_copy_only=False)])
        if len(self.known) > self.known.most or len(self.flat) > self.most_ids:
            kept = self.known.trim(np.diff(self.ends), self.most_ids)
            self.flat, self.ends = self.gather(kept)
        return ids, ends[np.r_[0, np.cumsum(words.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64)]


class WordBpe:
    """Encoder and decoder of one vocabulary file."""

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, self.special = spec["model"], {t["content"]: t["id"] for t in spec["added_tokens"]}
        vocab, mark = model["vocab"], model["end_of_word_suffix"]
        self.tokens = [""] * (1 + max(max(vocab.values()), *self.special.values()))
        for token, i in [*vocab.items(), *self.special.items()]:
            self.tokens[i] = token
        self.size = len(self.tokens)
        pairs = np.array([[vocab[a], vocab[b], vocab[a + b]] for a, b in model["merges"]], np.int64)
        keys = pairs[:, 0] * self.size + pairs[:, 1]
        order = np.argsort(keys, kind="stable")
        self.keys, self.rank, self.joined = keys[order], order.astype(np.int64), pairs[:, 2]
        symbols = _byte_symbols()
        self.inner = np.array([vocab[s] for s in symbols], np.int64)
        self.final = np.array([vocab[s + mark] for s in symbols], np.int64)
        self.cut = re.compile("(" + "|".join(map(re.escape, self.special)) + ")")
        self.numerals, self.names = pa.array([str(i) for i in range(self.size)]), pa.array(self.tokens)

    # -- pieces ------------------------------------------------------------------------------
    def pieces(self, text: str) -> list[str]:
        ascii_only, general = _patterns()
        if text.isascii():
            return ascii_only.findall(text.lower())
        text = unicodedata.normalize("NFC", text)
        if "Σ" in text:  # the library lowers each character on its own: no final sigma
            text = text.replace("Σ", "σ")
        return general.findall(text.lower())

    # -- merge rounds ------------------------------------------------------------------------
    def _ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left * self.size + right
        at = np.searchsorted(self.keys, key)
        at[at == len(self.keys)] = 0
        return np.where(self.keys[at] == key, self.rank[at], NONE)

    def merge(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces in one array, and where each piece begins (one more entry than pieces)."""
        raw = [p.encode("utf-8", "surrogatepass") for p in pieces]
        sizes = np.fromiter(map(len, raw), np.int64, len(raw))
        data = np.frombuffer(b"".join(raw), np.uint8)
        sym = self.inner[data]
        last = np.cumsum(sizes) - 1
        sym[last] = self.final[data[last]]
        word = np.repeat(np.arange(len(raw), dtype=np.int64), sizes)
        done: list[tuple[np.ndarray, np.ndarray]] = []
        rank = np.full(len(sym), NONE)
        inside = np.flatnonzero(word[1:] == word[:-1])
        rank[inside] = self._ranks(sym[inside], sym[inside + 1])
        while len(sym):
            begin = np.flatnonzero(np.r_[True, word[1:] != word[:-1]])
            best = np.minimum.reduceat(rank, begin)
            count = np.diff(np.r_[begin, len(sym)])
            if (best == NONE).any():
                live = np.repeat(best != NONE, count)
                done.append((word[~live], sym[~live]))
                sym, word, rank = sym[live], word[live], rank[live]
                best, count = best[best != NONE], count[best != NONE]
                if not len(sym):
                    break
            hit = rank == np.repeat(best, count)
            at = np.flatnonzero(hit)
            # overlapping occurrences (runs of one symbol): every second of a run, from its left
            run = np.cumsum(np.r_[True, np.diff(at) != 1])
            first = np.flatnonzero(np.r_[True, run[1:] != run[:-1]])
            odd = (np.arange(len(at)) - first[run - 1]) % 2
            at = at[odd == 0]
            sym[at] = self.joined[rank[at]]
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            moved = np.cumsum(keep) - 1
            sym, word, rank = sym[keep], word[keep], rank[keep]
            new = moved[at]
            touch = np.unique(np.r_[new, new[new > 0] - 1])
            touch = touch[touch < len(sym)]
            rank[touch] = NONE
            near = touch[touch + 1 < len(sym)]
            near = near[word[near] == word[near + 1]]
            rank[near] = self._ranks(sym[near], sym[near + 1])
        if not done:
            return np.zeros(0, np.uint32), np.zeros(len(raw) + 1, np.int64)
        words, syms = np.concatenate([d[0] for d in done]), np.concatenate([d[1] for d in done])
        order = np.argsort(words, kind="stable")
        ends = np.r_[0, np.cumsum(np.bincount(words, minlength=len(raw)))].astype(np.int64)
        return syms[order].astype(np.uint32), ends

    # -- texts -------------------------------------------------------------------------------
    def encode_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words without white space, and where each begins; special strings have their own id."""
        rows: dict[str, int] = {}
        cut, sizes = [], []
        for word in words:
            before = len(cut)
            for part in self.cut.split(word) if "<|" in word else (word,):
                if part in self.special:
                    cut.append(-1 - self.special[part])
                else:
                    cut += [rows.setdefault(p, len(rows)) for p in self.pieces(part)]
            sizes.append(len(cut) - before)
        flat, ends = self.merge(list(rows))
        at = np.array(cut, np.int64)
        special, own = at < 0, np.where(at < 0, 0, at)
        if not len(rows):
            flat, ends = np.zeros(1, np.uint32), np.array([0, 1])
        count = np.where(special, 1, np.diff(ends)[own])
        begins = np.r_[0, np.cumsum(count)]
        ids = flat[np.where(np.repeat(special, count), 0, np.repeat(ends[:-1][own] - begins[:-1], count) + np.arange(begins[-1]))]
        ids[begins[:-1][special]] = (-1 - at[special]).astype(np.uint32)
        return ids, begins[np.r_[0, np.cumsum(sizes)].astype(np.int64)]

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in one array, and where each text begins (one more entry than texts)."""
        return WordTable(self.encode_words).ids_of(pa.array([t or "" for t in texts], pa.string()))

    def decode(self, ids: Iterable[int]) -> str:
        """The vocabulary has no decoder, so tokens are joined by one space."""
        return " ".join(map(self.tokens.__getitem__, ids))

    def joined_by_space(self, ids: np.ndarray, ends: np.ndarray) -> tuple[pa.Array, pa.Array]:
        """Per text: its ids as decimals, and its tokens (the decoded text), each joined by one space."""
        at, cuts = pa.array(ids.astype(np.int32)), pa.array(ends.astype(np.int64))
        return tuple(pc.binary_join(pa.LargeListArray.from_arrays(cuts, x.take(at)), " ") for x in (self.numerals, self.names))


@lru_cache(2)
def encoder(path: str) -> WordBpe:
    """One encoder a worker and file."""
    return WordBpe(path)


def chunks(texts: pa.Array, most: int | None = None) -> Iterator[tuple[int, pa.Array]]:
    """Slices of a text column of about ``most`` bytes: (first row, texts; null as empty)."""
    texts = pc.fill_null(texts, "")
    part = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(np.int64)) // (most or CHUNK_BYTES)
    cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), len(texts)]
    for a, b in zip(cuts, cuts[1:]):
        if b > a:
            yield a, texts.slice(a, b - a)


def sha256s(texts: pa.Array) -> pa.Array:
    return pa.array([hashlib.sha256(x.as_buffer()).hexdigest() for x in texts], pa.string())


OUT = "doc_id long, n_tokens long, token_ids array<int>, ids_sha256 string, decoded_sha256 string"


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """Per row: id, n_tokens, token_ids (if asked for), and SHA-256 of the ids and of the decoded text.

    Other columns, whatever their names, are not read.  Null text counts as empty;
    repeated rows give repeated results; an empty table gives an empty result.
    """
    fields = [f for f in OUT.split(", ") if with_ids or not f.startswith("token_ids")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(path)
        table = WordTable(bpe.encode_words)
        for batch in batches:
            for first, texts in chunks(batch.column(1)):
                ids, ends = table.ids_of(texts)
                said, back = bpe.joined_by_space(ids, ends)
                cols = [batch.column(0).slice(first, len(texts)), pa.array(np.diff(ends))]
                if with_ids:
                    cols.append(pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids.view(np.int32))))
                names = ["doc_id", "n_tokens", *["token_ids"] * with_ids, "ids_sha256", "decoded_sha256"]
                yield pa.RecordBatch.from_arrays([*cols, sha256s(said), sha256s(back)], names)

    kind = dict(docs.dtypes)[id_col]
    fields[0] = f"doc_id {kind}"
    return docs.select(docs[id_col], docs[text_col]).mapInArrow(lambda batches: tidy(run(batches)), ", ".join(fields))
