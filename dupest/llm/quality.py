"""Line-first quality rules, with DataFrame functions alone.

Every line is judged on its own by the first rule that it fails:

* ``navigation``: three or more menu separators;
* ``symbols``: more marks of ``#*$%&|<>`` than a third of its words;
* ``shouting``: five words or more, most letters capital;
* ``boilerplate``: it begins like a licence, copyright, cookie, log-in or sharing notice;
* ``punctuation``: fewer than twenty words and no mark that ends a sentence or clause.

Failing lines go; a document that loses more than ``MOST_LOST`` of its text is rejected, as
is one that fails the base measures.  A 64-bit hash stands for a three-word window when a
document's windows are compared with each other.

Defined results: null and empty texts have zero in every measure and are not kept; lines
without a word are never judged; repeated rows give repeated results; other columns are not
read.  A text's windows are sorted, so very long texts cost n log n.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.llm.shared import SPACE, let, words

#: Largest share of a document's characters that the line rules may take.
MOST_LOST = 0.4
#: How boilerplate lines begin; symbols that count.
BOILERPLATE = (
    "licensed under", "this work is licensed", "copyright", "all rights reserved", "we use cookies", "this site uses cookies", "terms of use", "terms of service",
    "privacy policy", "subscribe to", "sign up", "log in", "login", "read more", "click here", "share this", "follow us", "javascript is", "powered by",
)
SYMBOLS = "#*$%&|<>"


def count_of(text: Column, chars: str) -> Column:
    return F.length(text) - F.length(F.translate(text, chars, ""))


def failed_rule(line: Column) -> Column:
    """Name of the first rule that a line (with a word) fails; null if it passes."""
    capitals, letters = F.length(F.regexp_replace(line, r"[^\p{Lu}]", "")), F.length(F.regexp_replace(line, r"[^\p{L}]", ""))
    # where capitals are more than half of the letters, two are neighbours or the last letter is one
    may_shout = line.rlike(r"\p{Lu}\P{L}*(?:\p{Lu}|$)")

    def of(n_words: Column) -> Column:
        return (
            F.when(line.rlike(r"(?:[|»›·•][^|»›·•]*){3}"), "navigation")
            .when(line.rlike(f"[{SYMBOLS}]") & (3 * count_of(line, SYMBOLS) > n_words), "symbols")
            .when((n_words >= 5) & may_shout & (2 * capitals > letters), "shouting")
            .when(line.rlike(rf"(?i)^{SPACE}*(?:©|{'|'.join(BOILERPLATE)})"), "boilerplate")
            .when((n_words < 20) & ~line.rlike(r"[.!?:;,…。！？)\"'”’»]"), "punctuation")
        )

    return let(F.regexp_count(line, F.lit(f"[^{SPACE[1:]}+")), of)


def covered_words(window_hashes: Column) -> Column:
    """Words in windows of three that a text holds twice or more, from the hashes of its windows in order."""

    def of_sorted(s: Column) -> Column:
        twice = F.filter(F.transform(s, lambda x, k: F.struct(x["i"].alias("i"), ((F.get(s, k - 1)["h"] == x["h"]) | F.coalesce(F.get(s, k + 1)["h"] == x["h"], F.lit(False))).alias("d"))), lambda x: x["d"])
        places = F.array_sort(F.transform(twice, lambda x: x["i"]))
        return let(places, lambda p: F.aggregate(F.transform(p, lambda x, k: F.least(F.lit(3), F.coalesce(F.get(p, k + 1) - x, F.lit(3)))), F.lit(0), lambda a, x: a + x))

    ordered = F.sort_array(F.transform(window_hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    return F.when(F.size(F.array_distinct(window_hashes)) == F.size(window_hashes), 0).otherwise(let(ordered, of_sorted))


def repeated_words(listed: Column) -> Column:
    """``covered_words`` of a list of words."""

    def of(w: Column) -> Column:
        at = F.sequence(F.lit(0), F.greatest(F.size(w) - 3, F.lit(0)))
        hashes = F.transform(at, lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))
        return F.when(F.size(w) < 4, 0).otherwise(let(hashes, covered_words))

    return let(listed, of)


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", most_lost: float = MOST_LOST) -> DataFrame:
    """Per row: id, base measures, clean_text, lost share of the text, failed line count, base_failed, kept."""
    text = F.coalesce(docs[text_col], F.lit(""))
    lines = F.split(text, "\n")
    with_word = F.filter(lines, lambda x: x.rlike(rf"[^\x20\x09-\x0D]"))
    base = docs.select(
        docs[id_col],
        F.transform(lines, lambda x: F.struct(x.alias("line"), F.when(x.rlike(r"[^\x20\x09-\x0D]"), failed_rule(x)).alias("rule"))).alias("judged"),
        let(words(docs[text_col]), lambda w: F.struct(F.size(w).cast("long").alias("n_words"), repeated_words(w).cast("long").alias("n_repeat_words"))).alias("w"),
        F.length(F.translate(text, " \t\n\x0b\f\r", "")).cast("long").alias("word_chars"),
        count_of(text, SYMBOLS).cast("long").alias("n_symbols"),
        let(with_word, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
    )
    judged = F.col("judged")
    gone = F.aggregate(F.filter(judged, lambda x: x["rule"].isNotNull()), F.lit(0), lambda a, x: a + F.length(F.translate(x["line"], " \t\n\x0b\f\r", "")))
    out = base.select(
        id_col,
        "w.n_words",
        "word_chars",
        "n_symbols",
        "n_dup_lines",
        "w.n_repeat_words",
        F.array_join(F.transform(F.filter(judged, lambda x: x["rule"].isNull()), lambda x: x["line"]), "\n").alias("clean_text"),
        F.size(F.filter(judged, lambda x: x["rule"].isNotNull())).cast("long").alias("n_failed_lines"),
        F.round(F.coalesce(F.try_divide(gone, F.col("word_chars")), F.lit(0.0)), 6).alias("lost"),
        ((F.col("w.n_words") < 50) | (100 * F.col("w.n_repeat_words") > 50 * F.col("w.n_words"))).alias("base_failed"),
    )
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("lost") <= most_lost))
