"""The training-data operators against brute force, and their edge cases."""

import collections
import gzip
import hashlib
import itertools
import math
import random
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from conftest import same
from pyspark.sql import functions as F

from dupest.llm import bpe, decontam, line_dedup, minhash, pii, quality, queries, shared, token_file, toxicity, url_filter, warc
from dupest.sources.storage import scratch

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "lorem ipsum dolor sit amet " * 8000


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls everywhere, empty, white-space and very long texts, ties and repeated rows."""
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, " \t\n", None, "a", 3), (4, LONG, "en", "a", 1), (5, LONG, "en", "a", 1), (6, "one", "en", None, 3), (6, "one", "en", None, 3), (None, "one two three four", "en", "b", 9), (7, "x" * 50_000, "en", "b", 1)]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def clashing(odd):
    """Extra columns named like those that operators add."""
    return odd.withColumns({c: F.lit("mine") for c in ("h", "score", "kept", "spans", "lines", "n_lines", "_host", "_bad", "class", "id", "component", "token_ids", "judged", "w")})


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron"), (2, None), (3, ""), (None, "a b c d e f g h i j k"), (4, "too short")], "item_id long, text string")


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_same_as_sql(name, spark, sf):
    same(name, spark, sf, queries.queries(), queries.oracle_sql())


# ---------------------------------------------------------------- quality
def test_quality_edges(odd, none, clashing):
    rows = {(r.doc_id, r.n_words): r for r in quality.judge(odd).collect()}
    assert rows[1, 0].kept is False and rows[3, 0].word_chars == 0 and rows[2, 0].n_dup_lines == 0
    assert rows[4, 40_000].n_repeat_words == 40_000 and rows[7, 1].word_chars == 50_000
    assert quality.judge(none).count() == 0 and quality.judge(clashing).count() == 9


@pytest.mark.parametrize("line,rule", [("Home | About | Contact | Help", "navigation"), ("a### b*** c%%% d", "symbols"), ("THIS IS ALL IN CAPITALS!", "shouting"), ("Licensed under X.", "boilerplate"), ("no mark at the end", "punctuation"), ("A plain line, with its mark.", None)])
def test_line_rules(spark, line, rule):
    assert spark.range(1).select(quality.failed_rule(F.lit(line)).alias("r")).first().r == rule


def test_shouting_is_told_by_counts_alone(spark):
    """The quick test before the counts drops no line that they would reject."""
    rng = random.Random(9)
    texts = ["".join(rng.choice("ABÉabé中1 .  ") for _ in range(rng.randrange(8, 40))) + rng.choice(["", ".", "A", "b!"]) for _ in range(3000)] + ["A b C d E", "a B c D e F", "Ab Cd Ef Gh I!"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "i long, t string").where(F.col("t").rlike("[^ ]"))
    for r in df.select("i", "t", quality.failed_rule(F.col("t")).alias("rule")).collect():
        letters = [c for c in r.t if c.isalpha()]
        shouts = len(r.t.split()) >= 5 and 2 * sum(c.isupper() for c in letters) > len(letters)
        assert (r.rule == "shouting") == shouts, r.t


def test_repeated_windows(spark):
    rng = random.Random(4)
    texts = [" ".join(rng.choice("abcd") for _ in range(rng.randrange(0, 40))) for _ in range(200)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in quality.judge(df).collect():
        w = texts[r.doc_id].split()
        seen = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        assert r.n_repeat_words == len({i + k for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for k in range(3)})


# ---------------------------------------------------------------- BPE and token files
@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.word_bpe_path())


def test_bpe_as_the_library(library):
    own, rng = bpe.WordBpe(queries.word_bpe_path()), random.Random(1)
    pool = list("aAbB'sStTrRevVmMlLdD  \t\n\x0b\x1c\x1d\x85\xa0 ​0123½²ⅧéÉΣσςİıßẞ中文😀‍️̱Hﬁ_-–!?.,<|>%&*#$):;Ωµ가ǅ") + ["<|startoftext|>", "<|endoftext|>", "<|", "aaaaaaaaaaaa"]
    texts = ["".join(rng.choice(pool) for _ in range(rng.randrange(30))) for _ in range(3000)] + ["".join(rng.choice("abcdefgh") for _ in range(20_000)), "a" * 30_000]
    ids, ends = own.encode(texts)
    for text, a, b in zip(texts, ends, ends[1:], strict=False):
        want = library.encode(text, add_special_tokens=False).ids
        assert ids[a:b].tolist() == want and own.decode(want) == library.decode(want, skip_special_tokens=False)
    said, back = own.joined_by_space(ids, ends)
    assert said.to_pylist() == [" ".join(map(str, ids[a:b])) for a, b in zip(ends, ends[1:], strict=False)]
    assert back.to_pylist() == [own.decode(ids[a:b]) for a, b in zip(ends, ends[1:], strict=False)]


def test_word_table_forgets_without_changing_results(monkeypatch):
    monkeypatch.setattr(bpe, "CACHED_WORDS", 5)
    other = bpe.WordBpe(queries.word_bpe_path())
    table = bpe.WordTable(other.encode_words)
    for k in range(20):
        texts = [f"the word{j} again number {j * k}" for j in range(k)]
        ids, _ = table.ids_of(pa.array(texts, pa.string()))
        assert len(table.known) <= 5 and ids.tolist() == [i for t in texts for i in other.merge(other.pieces(t))[0].tolist()]


def test_bpe_edges(odd, none, clashing):
    rows = bpe.encode_documents(clashing, queries.word_bpe_path()).collect()
    assert len(rows) == 9 and sorted(r.n_tokens for r in rows)[:3] == [0, 0, 0]
    assert all(len(r.token_ids) == r.n_tokens for r in rows)
    assert bpe.encode_documents(none, queries.word_bpe_path()).count() == 0


def test_words_encoded_together_are_as_alone(library):
    rng = random.Random(2)
    pool = list("aAbs'9²é中.,!%<|>-") + ["<|endoftext|>", "<|startoftext|>", "Σ"]
    texts = [" ".join("".join(rng.choice(pool[: rng.choice([9, 21])]) for _ in range(rng.randrange(1, 9))) for _ in range(rng.randrange(200))) for _ in range(60)]
    ids, ends = token_file.library_table(queries.word_bpe_path()).ids_of(pa.array(texts))
    for text, a, b in zip(texts, ends, ends[1:], strict=False):
        assert ids[a:b].tolist() == library.encode(text, add_special_tokens=False).ids


def test_token_files(odd, none, clashing, library):
    """All rows of an odd table, null ids last, extra columns not read."""
    texts = {r.doc_id: r.text or "" for r in odd.collect()}
    for shards, docs in ((1, odd), (3, odd), (3, clashing), (2, odd.where("doc_id is null"))):
        got = sorted(token_file.token_files(docs, queries.word_bpe_path(), shards=shards).collect(), key=lambda r: r.start)
        at = 0
        assert [r.doc_id for r in got] == sorted((r.doc_id for r in docs.collect()), key=lambda i: (i is None, i))
        for r in got:
            ids = np.array([*library.encode(texts[r.doc_id], add_special_tokens=False).ids, 1], "<u4")
            assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
            at += len(ids)
    assert token_file.token_files(none, queries.word_bpe_path()).count() == 0


# ---------------------------------------------------------------- decontamination
def test_decontamination(spark, odd, none, clashing, bench):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron"
    swapped = item.replace("delta", "DELTA2").replace("kappa", "other")
    docs = spark.createDataFrame([(1, f"some words before, {item.upper()}; and after"), (2, f"before {swapped} after"), (3, "nothing of the sort " * 30), (4, "alpha beta gamma delta " * 9), (None, item), (5, item), (5, item)], "doc_id long, text string")
    got = decontam.overlaps(docs, bench).collect()
    assert {(r.doc_id, r.item_id) for r in got} == {(1, 1), (2, 1), (5, 1)} and len(got) == 3
    assert {r.doc_id for r in decontam.decontaminate(docs, bench).collect()} == {3, 4, None}
    assert decontam.overlaps(odd, bench).count() == decontam.overlaps(none, bench).count() == decontam.overlaps(docs, bench.limit(0)).count() == 0
    assert decontam.decontaminate(clashing, bench).count() == 9


def test_every_accepted_pattern_is_found(spark):
    """All substitutions that the rule accepts, of items as long as the window and shorter, and of every fourth token."""
    items, docs, want = [], [], {}
    for n in range(1, 14):
        item = [f"i{n}x{k}" for k in range(n)]
        items.append((n, " ".join(item)))
        swaps = n - math.ceil(decontam.LEAST_SHARE * n)
        for m in range(swaps + 1):
            for places in itertools.combinations(range(n), m):
                want[len(docs), n] = (n - m, n)
                docs.append((len(docs), " ".join("other" if k in places else w for k, w in enumerate(item))))
    for n in (16, 20, 41):
        item = [f"i{n}x{k}" for k in range(n)]
        items.append((n, " ".join(item)))
        for start in range(4):
            text = ["other" if k % 4 == start else w for k, w in enumerate(item)]
            agree = [int(a == b) for a, b in zip(text, item, strict=True)]
            want[len(docs), n] = (max(sum(agree[a : a + 13]) for a in range(n - 12)), 13)
            docs.append((len(docs), " ".join(["before", *text, "after"])))
    got = decontam.overlaps(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r.doc_id, r.item_id): (r.n_agree, r.of) for r in got.collect()} == want


def test_decontamination_as_brute_force(spark):
    """Random substitutions in items of 1 to 40 tokens, against every alignment and window without any mask."""
    rng = random.Random(8)
    words = [f"v{i}" for i in range(400)]
    items = [[rng.choice(words) for _ in range(rng.choice([1, 2, 3, 4, 5, 6, 7, 9, 12, 13, 14, 20, 40]))] for _ in range(60)]
    docs = []
    for i in range(400):
        own = [w if rng.random() > 0.25 * rng.random() else rng.choice(words) for w in rng.choice(items)]
        docs.append([rng.choice(words) for _ in range(rng.randrange(6))] + own[rng.choice([0, 0, 1]) :] + [rng.choice(words) for _ in range(rng.randrange(6))])
    want = {}
    for (d, x), (b, y) in itertools.product(enumerate(docs), enumerate(items)):
        of = min(len(y), decontam.WINDOW)
        best = max((sum(x[i + k] == y[j + k] for k in range(of)) for i in range(len(x) - of + 1) for j in range(len(y) - of + 1)), default=0)
        if best >= decontam.LEAST_SHARE * of:
            want[d, b] = (best, of)
    frames = [spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(rows)], f"{key} long, text string") for key, rows in (("doc_id", docs), ("item_id", items))]
    assert {(r.doc_id, r.item_id): (r.n_agree, r.of) for r in decontam.overlaps(*frames).collect()} == want


@pytest.mark.parametrize("limit", [0, 10])
def test_ids_are_taken_out_by_shuffle_and_by_broadcast(spark, clashing, bench, monkeypatch, limit):
    monkeypatch.setattr(shared, "SMALL_IDS", limit)
    docs = clashing.withColumn("text", F.when(F.col("doc_id") == 6, bench.first().text).otherwise(F.col("text")))
    left = decontam.decontaminate(docs, bench)
    assert left.columns == docs.columns and sorted(map(str, (r.doc_id for r in left.collect()))) == sorted(map(str, [1, 2, 3, 4, 5, None, 7]))


def test_hot_keys_of_a_join_are_dealt_out(spark, monkeypatch):
    monkeypatch.setattr(shared, "MOST_OF_KEY", 7)
    many = spark.createDataFrame([(min(i % 50, 3), i) for i in range(400)], "k long, x long")
    one = spark.createDataFrame([(i, i * i) for i in range(40)], "k long, y long")
    for limit in (0, 100):
        monkeypatch.setattr(shared, "SMALL_IDS", limit)
        got = shared.spread_join(many, one, "k", "x", many.groupBy("k").agg(F.count("*").alias("c"))).select("k", "x", "y")
        assert sorted(map(tuple, got.collect())) == sorted((min(i % 50, 3), i, min(i % 50, 3) ** 2) for i in range(400))


# ---------------------------------------------------------------- PII
PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(digits: str) -> bool:
    values = [int(c) * (1 + i % 2) for i, c in enumerate(reversed(digits))]
    return sum(v - 9 * (v > 9) for v in values) % 10 == 0


def account_spans(text: str):
    """Account numbers and social security numbers, one start after the other and one character at a time."""
    lengths = {c: n for n, cs in pii.IBAN_LENGTHS.items() for c in cs.split()}
    capitals, digits = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
    plain = capitals + capitals.lower() + digits
    at = 0
    while at < len(text):
        head = text[at : at + 4]
        fits = len(head) == 4 and head[0] in capitals and head[1] in capitals and head[2] in digits and head[3] in digits and not (at and text[at - 1] in plain)
        most = lengths.get(head[:2], 34)
        end, got = at + 4, 4
        while fits and got < most:
            step = 1 if text[end : end + 1] == " " else 0
            if not text[end + step : end + step + 1] or text[end + step] not in capitals + digits:
                break
            end, got = end + step + 1, got + 1
        if fits and got >= (most if head[:2] in lengths else 15) and not (text[end : end + 1] and text[end] in plain):
            moved = "".join(str(int(c, 36)) for c in text[at:end].replace(" ", "")[4:] + head)
            if int(moved) % 97 == 1:
                yield "iban", at, end
            at = end
        else:
            at += 1
    for at in range(len(text) - 10):
        m = text[at : at + 11]
        if all((c == "-") if k in (3, 6) else (c in digits) for k, c in enumerate(m)) and not (at and text[at - 1] in digits + "-") and not (text[at + 11 : at + 12] and text[at + 11] in digits + "-"):
            if m[:3] not in ("000", "666") and m[0] != "9" and m[4:6] != "00" and m[7:] != "0000":
                yield "ssn", at, at + 11


def base_spans(text: str):
    for kind, pattern in PATTERNS.items():
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m[0])
            if {"email": True, "ip": kind != "ip" or all(int(x) <= 255 for x in m[0].split(".")), "card": 16 <= len(digits) <= 19 and luhn(digits), "phone": 8 <= len(digits) <= 15}[kind]:
                yield kind, m.start(), m.end()


def test_pii_as_brute_force(spark, clashing, none):
    rng = random.Random(3)
    pool = ["a", "b@", "x.y", "@", "@c.d", "1", "22", "255.", "0.", "1.2.3.4", " ", "-", "+1", "(555) ", "4111 1111 1111 1111", "4111-1111-1111-1111", "é", "😀", "%", "_", "\n", "00255.1.1.1", "mail ", "DE89370400440532013000", "GB82 WEST 1234 5698 7654 32", "XX", "A", "123-45-6789", "900-12-3456", "-"]
    rows = [(i, "".join(rng.choice(pool) for _ in range(rng.randrange(25)))) for i in range(1500)] + [(-1, None), (-2, ""), (-3, "a" * 100_000), (-4, "a@b" + ".c" * 20_000), (-5, "1 " * 20_000), (-6, "+1" + "-" * 50_000), (-7, "é mail a.b@c.d 1.2.3.4 " * 20_000)]
    texts = dict(rows)
    for r in pii.find_pii(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        text = texts[r.doc_id] or ""
        assert [(s.kind, s.start, s.end) for s in r.spans] == [*base_spans(text), *account_spans(text)]
        for s in r.spans[:500]:
            kind = next(k for k in pii.KINDS if k.name == s.kind)
            near = f"{text[max(s.start - pii.NEAR, 0) : s.start]} {text[s.end : s.end + pii.NEAR]}".lower()
            assert s.score == pytest.approx(kind.base_score + pii.NEAR_ADDS * bool(re.search(rf"\b(?:{kind.context})", near)))
    assert pii.find_pii(clashing).count() == 9 and pii.find_pii(none).count() == 0


def test_pii_validators_context_and_masks(spark):
    df = spark.createDataFrame([(1, "iban DE89 3704 0044 0532 0130 00, GB82WEST12345698765432, DE88 3704 0044 0532 0130 00; ssn 123-45-6789 or 000-12-3456")], "doc_id long, text string")
    spans = pii.find_pii(df).first().spans
    assert [(s.kind, s.start) for s in spans if s.kind in ("iban", "ssn")] == [("iban", 5), ("iban", 34), ("ssn", 91)]
    assert {s.score for s in spans if s.kind == "iban"} == {1.0} and [s.score for s in spans if s.kind == "ssn"] == [0.7]
    assert pii.mask_pii(df).first().text.startswith("iban <iban>, <iban>, DE88")


def test_spans_of_a_long_text_cost_its_length(spark):
    """32 times the addresses take nowhere near 1024 times the time."""
    def seconds(n):
        df = spark.createDataFrame([(1, "é mail a@b.cd and " * n)], "doc_id long, text string")
        began = time.time()
        assert pii.find_pii(df).select(F.size("spans").alias("n")).first().n == n
        return time.time() - began

    seconds(100)
    assert seconds(64_000) < 60 * max(seconds(2000), 0.05)


def test_masks_are_what_spans_say(spark):
    rows = [(i, t) for i, t in enumerate(["a@b.cd é 1.2.3.4 and +1 555 123 4567", "@ 4111 1111 1111 1111 4111", "", None, "no value"])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.text for r in pii.mask_pii(df).collect()}
    assert got == {0: "<email> é <ip> and <phone>", 1: "@ 4111 1111 1111 1111 4111", 2: "", 3: "", 4: "no value"}


def test_accounts_end_at_their_country_s_length(spark):
    numbers = ["DE89370400440532013000", "DE89 3704 0044 0532 0130 00", "GB82 WEST 1234 5698 7654 32", "NO93 8601 1117 947"]
    tails = ["", " Please pay", " Thanks", " BIC COBADEFF", " 2024", " 1 A", " GB82WEST12345698765432 X"]
    cases = list(enumerate(itertools.product(numbers, tails)))
    df = spark.createDataFrame([(i, f"IBAN {number}{tail}") for i, (number, tail) in cases], "doc_id long, text string")
    spans = {r.doc_id: [(s.start, s.end) for s in r.spans if s.kind == "iban"] for r in pii.find_pii(df).collect()}
    for i, (number, tail) in cases:
        second = 5 + len(number) + 1
        assert spans[i] == [(5, 5 + len(number)), *[(second, second + 22)] * ("WEST" in tail)], (number, tail)
    assert pii.mask_pii(df.where("doc_id = 1")).first().text == "IBAN <iban> Please pay"


# ---------------------------------------------------------------- lines
def test_line_dedup(spark, odd, none, clashing):
    rows = [(i, f"Menu\nown line {i}\n Menu \n", "en", "a", 0) for i in range(20)] + [(100 + i, f"Menu\ntext {i}", "en", "b", 0) for i in range(2)] + [(200 + i, "copy\nof all", "en", "c", 0) for i in range(30)]
    got = {r.doc_id: r for r in line_dedup.drop_boilerplate(spark.createDataFrame(rows, DOCS)).collect()}
    assert got[3].text == "own line 3\n" and (got[3].n_lines, got[3].n_dropped) == (4, 2)
    assert got[100].text == "Menu\ntext 0" and got[200].text == "copy\nof all"
    assert line_dedup.drop_boilerplate(none).count() == 0 and line_dedup.drop_boilerplate(odd).count() == 9
    mine = line_dedup.drop_boilerplate(clashing)
    assert mine.count() == 9 and set(clashing.columns) <= set(mine.columns)


@pytest.mark.parametrize("most", [0, 10**6])
def test_lists_go_by_shuffle_and_by_broadcast(spark, monkeypatch, most):
    monkeypatch.setattr(line_dedup, "SMALL_LINES", most)
    rows = [(i, f"Menu {i % 2}\nown line {i}", "en", ["a", "b", None][i % 3], 0) for i in range(90)] + [(200 + i, None, "en", "a", 0) for i in range(2)] + [(300, "", None, None, 0)]
    df = spark.createDataFrame(rows, DOCS)
    cleaned = line_dedup.drop_boilerplate(df)
    got = {r.doc_id: r for r in cleaned.collect()}
    assert len(got) == len(rows) and all(got[i].text == f"own line {i}" and got[i].n_dropped == 1 for i in range(90))
    assert got[200].text is None and got[300].text == "" and got[300].source is None


def test_a_page_of_many_boilerplate_lines(spark):
    """A line is looked up in one cell, however long its host's list is."""
    many = [f"menu {k}" for k in range(6000)]
    rows = [(i, "\n".join([*many, f"own {i}"]), "en", "a", 0) for i in range(12)]
    got = line_dedup.drop_boilerplate(spark.createDataFrame(rows, DOCS)).collect()
    assert all(r.text == f"own {r.doc_id}" and r.n_dropped == 6000 for r in got)


def test_rare_boilerplate_of_a_hot_source_goes(spark):
    licence, shared = "Licensed under CC BY-NC 4.0.", "A long line that many pages share, " * 20
    lines = lambda i: [f"own {i}", *[licence] * (i < 12), *[shared] * (20 <= i < 28), *["on five"] * (40 <= i < 45)]
    rows = [(i, "\n".join(lines(i)), "en", "hot", 0) for i in range(1000)] + [(1000 + i, f"{licence}\ntext {i}", "en", "small", 0) for i in range(4)]
    got = {r.doc_id: r for r in line_dedup.drop_boilerplate(spark.createDataFrame(rows, DOCS)).collect()}
    assert all(got[i].text == f"own {i}" for i in [*range(12), *range(20, 28)])
    assert got[40].text == "own 40\non five" and got[1000].text == f"{licence}\ntext 0"
    assert sum(r.n_dropped for r in got.values()) == 12 + 8


# ---------------------------------------------------------------- toxicity
def test_toxicity_learns_subwords(spark):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice(["an", "er", "on", "the", "st", "re"]) for _ in range(rng.randrange(1, 4)))
    rows, labels = [], []
    for i in range(800):
        text = [word() for _ in range(60)]
        toxic = i % 4 == 0
        if toxic:
            for _ in range(3):
                text[rng.randrange(60)] = "vilgro" + word()
        rows.append((i, " ".join(text)))
        labels.append((i, int(toxic)))
    docs, marks = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    truth = dict(labels)
    got = toxicity.judge(docs, marks).collect()
    assert {r.doc_id for r in got if r.held_out} == {i for i in truth if zlib.crc32(str(i).encode()) % 4 == 2}
    held = [r for r in got if r.held_out]
    assert sum(r.predicted == truth[r.doc_id] for r in held) >= 0.95 * len(held)
    assert toxicity.without_toxic(docs, marks).count() == sum(r.predicted == 0 for r in got)


def test_toxicity_learns_from_a_few_marks(spark):
    """A word met fewer than 50 times still counts: 20 toxic documents, each with it once."""
    rng = random.Random(3)
    docs = [(i, " ".join(rng.choice(["ander", "onest", "there", "stern", "erone"]) for _ in range(30)) + (" vilgro" if i % 10 == 0 else " stone")) for i in range(400)]
    marks = [(i, int(i % 10 == 0)) for i, _ in docs[:200]]
    got = toxicity.judge(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, toxic int")).collect()
    fresh = [r for r in got if r.doc_id >= 200 or r.held_out]
    assert all(r.predicted == int(r.doc_id % 10 == 0) for r in fresh)


def test_toxicity_scores_as_word_for_word(spark):
    """A trained model's scores from their definition: n-grams one by one, means of means, one text at a time."""
    rng = random.Random(5)
    texts = [" ".join(rng.choice(["ander", "onest", "thére", "Stern", "😀", "vilgro", "a", "\x00b"]) for _ in range(rng.randrange(0, 25))) for _ in range(120)]
    labels = np.array([float("vilgro" in t) for t in texts])
    model = toxicity.train(texts, labels, 0.2)

    def slot(gram: str, whole: bool) -> int:
        if whole:
            b = zlib.crc32(gram.encode())
        else:
            b = 0
            for i, c in enumerate(gram):
                b = ord(c) + 7 if i == 0 else (b * 1_099_511_628_211 ^ ord(c)) % 2**64
            b = (b * 1_099_511_628_211 + len(gram)) % 2**64
        b ^= b >> 29
        return (b * 0x9E3779B97F4A7C15 % 2**64 >> 32) % toxicity.BUCKETS

    def naive(text: str) -> float:
        words = []
        for w in text.lower().split():
            m = f"<{w}>"
            slots = [slot(w, True)] + [slot(m[a : a + n], False) for n in toxicity.GRAMS for a in range(len(m) - n + 1)]
            words.append(sum(float(model.bucket[x]) for x in slots) / len(slots))
        return 1 / (1 + math.exp(-(model.bias + (sum(words) / len(words) if words else 0.0))))

    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.score for r in toxicity.score(df, model).collect()}
    assert all(got[i] == pytest.approx(naive(t), abs=1e-9) for i, t in enumerate(texts)) and max(got.values()) > 0.5 > min(got.values())


def test_forgotten_words_score_the_same(monkeypatch):
    monkeypatch.setattr(toxicity, "CACHED_WORDS", 30)
    rng = random.Random(3)
    model = toxicity.Model(np.random.default_rng(1).normal(size=toxicity.BUCKETS).astype(np.float32), 0.1)
    scorer = toxicity.Scorer(model)
    for _ in range(40):
        texts = [" ".join(f"w{min(rng.randrange(100), rng.randrange(100))}" for _ in range(rng.randrange(12))) for _ in range(5)]
        assert np.allclose(scorer(pa.array(texts)), toxicity.Scorer(model)(pa.array(texts))) and len(scorer.known) <= 30


def test_the_loss_falls_in_training():
    rng = random.Random(6)
    texts = [" ".join([rng.choice(["ander", "onest", "there"]) for _ in range(8)] + ["vilgro"] * (i % 3 == 0)) for i in range(60)]
    labels = np.array([float("vilgro" in t) for t in texts])

    def loss(model):
        total = 0.0
        for t, y in zip(texts, labels, strict=True):
            words = toxicity.words_of(t)
            p = 1 / (1 + math.exp(-(model.bias + model.word_scores(words).mean())))
            total -= math.log(p if y else 1 - p)
        return total / len(texts)

    share = labels.mean()
    steps = [toxicity.train(texts, labels, share, steps=n) for n in (0, 5, 10, 20)]
    losses = [loss(m) for m in steps]
    assert all(a > b for a, b in zip(losses, losses[1:])) and losses[-1] < 0.1


def test_the_sample_is_bounded_in_characters(spark):
    rows = [(i, ("vilgro " if i % 2 else "ander ") * (5000 if i < 8 else 20)) for i in range(200)]
    marks = spark.createDataFrame([(i, i % 2) for i, _ in rows], "doc_id long, toxic int")
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    texts, labels, _ = toxicity.sampled(docs, marks, chars=30_000)
    assert sum(len(t) for t, y in zip(texts, labels, strict=True) if y) <= 30_000 and sum(len(t) for t, y in zip(texts, labels, strict=True) if not y) <= 30_000
    assert set(texts) <= {t for _, t in rows} and 0.4 < labels.mean() < 0.6
    got = toxicity.score(docs, toxicity.fit(docs, marks, chars=30_000)).collect()
    assert all((r.score >= 0.5) == bool(r.doc_id % 2) for r in got)


@pytest.mark.parametrize("toxic,clean,floor", [(37, 268, 1), (20, 3000, 1), (1500, 3000, 50)])
def test_the_floor_follows_the_rarer_label(toxic, clean, floor):
    assert toxicity.least_seen(np.array([1.0] * toxic + [0.0] * clean)) == floor


def test_toxicity_edges(odd, none, clashing, spark):
    marks = spark.createDataFrame([(1, 1), (2, None), (None, 1), (4, 0)], "doc_id long, toxic int")
    assert all(0 <= r.score <= 1 for r in toxicity.judge(odd, marks).collect())
    assert toxicity.judge(none, marks).count() == 0 and toxicity.judge(odd, marks.limit(0)).first().score == pytest.approx(0.5)
    assert toxicity.without_toxic(clashing, marks).columns == clashing.columns


# ---------------------------------------------------------------- URLs
@pytest.mark.parametrize("url,want", [
    (None, ("", "", None, "allow")), ("no scheme", ("", "", None, "allow")), ("http://Sub.Example.ORG/es/x?q", ("sub.example.org", "/es/x", "example.org/es/", "block")),
    ("http://example.org/en/2", ("example.org", "/en/2", "org/", "allow")), ("http://x.com/de/", ("x.com", "/de/", "com/de/", "block")), ("http://notcom/de/", ("notcom", "/de/", None, "allow")),
    ("http://a.org", ("a.org", "", None, "allow")), ("http://a.net/login", ("a.net", "/login", None, "block")), ("http://ads.a.net/x", ("ads.a.net", "/x", None, "block")), ("http://a.net/uploads/x", ("a.net", "/uploads/x", None, "allow")),
])
def test_urls(spark, url, want):
    r = url_filter.judge_urls(spark.createDataFrame([(1, url)], "page_id long, url string")).first()
    assert (r.host, r.path, r.rule, r.verdict) == want


def production_rules():
    return [*(url_filter.host_rule(*r) for r in url_filter.HOST_RULES), *(url_filter.pattern_rule(p) for p in url_filter.PATTERN_RULES)]


def test_rule_index_finds_what_all_rules_find():
    """Judged by the candidates that the index fetches, and by every rule; host rules also by splitting labels."""
    rules, rng = production_rules(), random.Random(5)
    index, every = url_filter.RuleIndex(rules), url_filter.RuleIndex(rules)
    every.candidates = lambda url: every.rules
    parts = ["http://", "ads.", "ads-", "doubleclick.", "casino", "-", "x", ".net", ".org", ".com", "example", "EXAMPLE.org", "/", "/es/", "/en/1", "/fr/", "/de/", "login", ".exe", "?", "sessionid=", "banner", "utm_source=", "&", "#", "porn", "cart", "a", "-bets.", "é", "\n"]
    decided = collections.Counter()
    for _ in range(6000):
        url = rng.choice(["http://", "", "x"]) + "".join(rng.choice(parts) for _ in range(rng.randrange(10)))
        got = index.judge(url)
        assert got == every.judge(url)
        host, path, rule, verdict, pattern = got
        fits = [(h + p, v) for h, p, v in url_filter.HOST_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert (rule, verdict) == max(fits, key=lambda x: len(x[0])) if fits else rule is None
        decided[rule or pattern] += 1
    assert len(decided) > 15


def test_rules_are_fetched_by_their_rarest_token():
    index = url_filter.RuleIndex(production_rules())
    assert not index.always or all(not r.tokens for r in (index.rules[i] for i in index.always))
    filed = {index.rules[i].text: t for t, rows in index.by_token.items() for i in rows}
    assert filed["example.org/es/"] == "es" and filed["example.org/en/1"] == "en" and filed["com/de/"] == "de" and filed["||ads-"] == "ads"
    few = index.candidates("http://blog.tionsh.example.com/en/5925?page=2&ref=x")
    assert len(few) < 6 + len(index.always) and len(index.rules) > 70


@pytest.mark.parametrize("url,verdict", [("http://a.net/?u=http://ads.x/", "allow"), ("http://a.net/#http://casino.x/", "allow"), ("http://m.casino-win.example.net/", "block"), ("http://free-bets.example.net/x", "block"), ("HTTP://ADS.Example.net/", "block"), ("ads.example.net", "allow")])
def test_anchored_rules_are_bound_to_the_own_host(url, verdict):
    assert url_filter.RuleIndex(production_rules()).judge(url)[3] == verdict


def test_url_edges(spark):
    long = "http://a.net/" + "x/" * 100_000
    rows = [(1, None, "mine"), (2, "", "mine"), (3, long, "mine"), (3, long, "mine"), (None, "http://a.org/", None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, host string")
    got = url_filter.judge_urls(pages).collect()
    assert [(r.page_id, r.host, r.verdict) for r in got] == [(1, "", "allow"), (2, "", "allow"), (3, "a.net", "allow"), (3, "a.net", "allow"), (None, "a.org", "allow")]
    assert got[2].path == long[12:] and url_filter.judge_urls(pages.limit(0)).count() == 0


# ---------------------------------------------------------------- WARC
def test_warc(spark):
    pages = spark.createDataFrame([(i, f"http://a/{i}", f"<p>{i}</p>" * (i % 7)) for i in range(500)] + [(None, None, None), (3, "http://a/3", "again")], "page_id long, url string, html string")
    got = warc.fixity(pages, flip_every=50, pages_per_file=40).collect()
    assert len(got) == 502 and {r.page_id for r in got if not r.intact} == {i for i in range(500) if i % 50 == 7}
    assert all(r.intact for r in warc.fixity(pages, pages_per_file=40).collect())
    assert warc.fixity(pages.limit(0)).count() == 0


def test_warc_records(spark):
    """Whole records by their headers, each with an id of its own, from files bounded by bytes."""
    rows = [(i % 5, "http://a/\r\nX: y" if i == 3 else f"http://a/{i}", "é" * i * 400) for i in range(30)] + [(None, None, "x" * 3_000_000), (1, None, None)]
    pages = spark.createDataFrame([(*r, "mine", "mine") for r in rows], "page_id long, url string, html string, shard string, file string").repartition(1)
    index = warc.write_archive(pages, scratch(spark, "w"), bytes_per_file=200)
    found, files = [], {r["file"] for r in index.collect()}
    for file in files:
        store, path = token_file._open(file)
        with store.open_input_file(path) as f:
            found += list(warc.parse_records(gzip.decompress(f.read())))
    assert len(files) > 5 and len({h["WARC-Record-ID"] for _, _, h, _ in found}) == len(rows)
    assert sorted(b for *_, b in found) == sorted((r[2] or "").encode() for r in rows)
    for _, length, heads, body in found:
        assert heads["WARC-Block-Digest"] == f"sha256:{hashlib.sha256(body).hexdigest()}" and heads["WARC-Date"] == warc.DATE and "X" not in heads
    assert sorted(length for _, length, _, _ in found) == sorted(r["record_length"] for r in index.collect())


def test_replicas_are_copied_in_ranges(spark, monkeypatch):
    monkeypatch.setattr(warc, "RANGE", 64)
    pages = spark.createDataFrame([(i, "u", f"{i} {random.Random(i).random()}" * 20) for i in range(40)], "page_id long, url string, html string")
    got = warc.fixity(pages, flip_every=9, pages_per_file=7).collect()
    assert {r.page_id for r in got if not r.intact} == {7, 16, 25, 34}


def test_missing_replica_files_count_as_damage(spark):
    pages = spark.createDataFrame([(i, "u", "x") for i in range(20)], "page_id long, url string, html string").repartition(2)
    folder = scratch(spark, "w")
    index = warc.write_archive(pages, f"{folder}/one", 5)
    copies = warc.copy_archive(index, f"{folder}/two")
    lost = copies.orderBy("shard").first()["shard"]
    bad = warc.audit(warc.merkle_levels(warc.digests(index, index.select("shard", "file"))), warc.merkle_levels(warc.digests(index, copies.where(F.col("shard") != lost))))
    assert {r["shard"] for r in bad.collect()} == {lost} and bad.count() == index.where(F.col("shard") == lost).count()


# ---------------------------------------------------------------- near duplicates
def brute_force(texts: dict, k: int, percent: int) -> dict:
    sets = {}
    for i, t in texts.items():
        w = (t or "").encode().lower().split()
        n = min(k, len(w))
        sets[i] = {tuple(w[a : a + n]) for a in range(len(w) - n + 1)} if w else set()
    up = {i: i for i in texts}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for a in texts:
        for b in texts:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    x, y = sorted((top(a), top(b)))
                    up[y] = x
    return {i: (len(sets[i]), top(i)) for i in texts}


@pytest.mark.parametrize("k,percent", [(3, 85), (5, 80)])
def test_near_duplicates_as_brute_force(spark, k, percent):
    rng = random.Random(11)
    words = [f"w{i}" for i in range(50)]
    texts = {}
    for family in range(12):
        base = [rng.choice(words) for _ in range(rng.randrange(3, 120))]
        for _ in range(rng.randrange(1, 14)):
            copy = list(base)
            for _ in range(rng.randrange(0, 6)):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            texts[len(texts) * 3] = " ".join(copy).upper() if family % 2 else " ".join(copy)
    got = minhash.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), k, percent).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_force(texts, k, percent)
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


@pytest.mark.parametrize("heavy", [2, 256])
def test_texts_that_share_a_passage(spark, monkeypatch, heavy):
    """Buckets of many texts that are alike but not enough, with links hidden among them; hot keys dealt out."""
    monkeypatch.setattr(minhash, "HEAVY_BUCKET", heavy)
    monkeypatch.setattr(shared, "MOST_OF_KEY", 3)
    rng = random.Random(12)
    passage = [f"p{i}" for i in range(60)]
    texts = {}
    for i in range(0, 150, 2):
        own = [f"o{rng.randrange(10**6)}" for _ in range(rng.choice([9, 14, 18]))]
        texts[i] = " ".join(own + passage)
        if i % 5 == 0:
            own[rng.randrange(len(own))] = "changed"
            texts[1000 - i] = " ".join(own + passage)
    got = minhash.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), 3, 85).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute_force(texts, 3, 85)


def test_near_duplicate_edges(odd, none, clashing):
    rows = [(r.doc_id, r.component_id, r.kept) for r in minhash.near_duplicates(odd).collect()]
    assert sorted(rows, key=str) == sorted([(1, 1, True), (2, 2, True), (3, 3, True), (4, 4, True), (5, 4, False), (6, 6, True), (6, 6, True), (None, None, True), (7, 7, True)], key=str)
    assert minhash.near_duplicates(none).count() == 0 and minhash.near_duplicates(clashing).count() == 9


def test_components(spark):
    rng = random.Random(2)
    edges = [(i, i + 1) for i in range(60)] + [(200, 100 + i) for i in range(30)] + [(rng.randrange(300, 330), rng.randrange(300, 330)) for _ in range(40)]
    up = {x: x for e in edges for x in e}
    for _ in range(200):
        for a, b in edges:
            up[a] = up[b] = min(up[a], up[b])
    got = {r["id"]: r["component"] for r in minhash.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {k: v for k, v in up.items() if any(k in e and e[0] != e[1] for e in edges)}


def test_parity_maps_never_drop_a_link():
    rng = np.random.default_rng(0)
    for n in (3, 50, 400, 3000):
        a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64) * np.uint64(2))
        b = np.unique(np.r_[a[: n * 9 // 10], rng.integers(0, 1 << 63, n // 10).astype(np.uint64)])
        bits = sum(int(x).bit_count() for x in (minhash.parity_map(a) ^ minhash.parity_map(b)).view(np.uint64))
        assert bits <= len(np.setxor1d(a, b))


# ---------------------------------------------------------------- pipeline
@pytest.mark.parametrize("limit", [0, 10**6])
def test_stages_on_odd_tables(spark, odd, none, clashing, tmp_path, monkeypatch, limit):
    """Every stage but the last keeps the columns, and the rows that nothing is wrong with: nulls, empty texts, repeated rows."""
    import corpus_pipeline as c

    monkeypatch.setattr(shared, "SMALL_IDS", limit)
    spark.createDataFrame([(1, 1, 0), (2, None, None), (None, 1, 1), (4, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, "alpha beta gamma delta epsilon zeta eta theta"), (None, None)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    left = {"toxicity": 9, "line dedup": 9, "near duplicates": 8, "decontamination": 9}  # the copy of the long text goes
    for name, stage in c.STAGES[:-1]:
        for docs in (odd, clashing):
            out = stage(spark, docs, str(tmp_path))
            assert out.columns == docs.columns and out.count() == left[name], name
        assert stage(spark, none, str(tmp_path)).count() == 0
    assert c.STAGES[-1][1](spark, clashing, str(tmp_path)).count() == 9 and c.STAGES[-1][1](spark, none, str(tmp_path)).count() == 0


def test_pipeline(spark, sf, library):
    import corpus_pipeline as c

    assert [n for n, _ in c.STAGES] == ["toxicity", "line dedup", "near duplicates", "decontamination", "BPE"]
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    steps = [docs]
    for _, stage in c.STAGES[:-1]:
        steps.append(stage(spark, steps[-1], sf).persist())
        assert steps[-1].columns == docs.columns
    rows = [{r.doc_id: r for r in s.collect()} for s in steps]
    marks = spark.read.parquet(f"{sf}/labels.parquet")
    assert set(rows[1]) == {r.doc_id for r in toxicity.judge(docs, marks).where("predicted = 0").collect()}
    assert set(rows[2]) == set(rows[1]) and all(len(rows[2][i].text) == rows[2][i].n_chars <= len(rows[1][i].text) for i in rows[2])
    want = brute_force({i: r.text for i, r in rows[2].items()}, 5, 80)
    assert set(rows[3]) == {i for i, (_, top) in want.items() if i == top}
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert not any(x in r.text for r in rows[4].values() for x in items) and set(rows[4]) <= set(rows[3])
    last = c.run(spark, sf).collect()
    assert {r.doc_id for r in last} == set(rows[4])
    for r in last:
        ids = library.encode(rows[4][r.doc_id].text, add_special_tokens=False).ids
        assert list(r.token_ids) == ids and r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
