"""Quality rules by distribution divergence, in DataFrame operations only.

Counts of every text come first, in one pass without a shuffle.  The histogram of its
character classes and of its common words is then compared with that of its language
by the Jensen-Shannon distance (base 2, so between 0 and 1); short texts and texts with
few common words are not judged by a histogram they cannot fill.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import written

#: Frequent function words of five languages.
COMMON_WORDS = (
    "the of and to in is was that for it on with as be by at this from or an are not "
    "der die das und den von zu mit sich des auf für ist im dem nicht ein eine als "
    "de la le les et des en un une du dans est pour que qui sur avec au par "
    "el los las y del se por con una su para es al lo como más "
    "il di che non per sono della nel".split()
)
CLASSES = ("upper", "digit", "punctuation", "symbol", "space", "wide", "other")
SYMBOLS = "#*$%&|<>"
SPACE_RUN = r"[\x20\x09-\x0D]+"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` over a value that is worked out once a row."""
    return F.get(F.transform(F.array(value), body), 0)


def words_of(text: Column) -> Column:
    """Runs of characters outside ``\\x20`` and ``\\x09-\\x0D``."""
    return F.array_remove(F.split(text, SPACE_RUN), "")


def repeated_window_words(words: Column, width: int = 5) -> Column:
    """Words that lie in a window of ``width`` words found twice or more, the first included.

    Windows are compared by 64-bit hashes.  Only texts with an equal pair sort them.
    """
    def starts(windows: Column) -> Column:
        def repeated(s: Column) -> Column:
            at = F.sequence(F.lit(0), F.size(s) - 1)
            same = lambda i, j: F.get(s, i)["h"] == F.get(s, j)["h"]
            return F.array_sort(F.transform(F.filter(at, lambda i: F.coalesce(same(i, i - 1), F.lit(False)) | F.coalesce(same(i, i + 1), F.lit(False))), lambda i: F.get(s, i)["i"]))

        return let(F.sort_array(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i")))), repeated)

    def covered(p: Column) -> Column:
        gaps = F.transform(p, lambda x, k: F.least(F.lit(width), F.coalesce(F.get(p, k + 1) - x, F.lit(width))))
        return F.aggregate(gaps, F.lit(0), lambda a, x: a + x)

    def count(hashes: Column) -> Column:
        n = F.size(hashes)
        windows = F.transform(F.sequence(F.lit(0), n - width), lambda i: F.xxhash64(*[F.get(hashes, i + k) for k in range(width)]))
        whole = let(windows, lambda w: F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0)).otherwise(let(starts(w), covered)))
        return F.when(n < width, F.lit(0)).otherwise(whole)

    return let(F.transform(words, lambda w: F.xxhash64(w)), count)


def _removed(text: Column, pattern: str) -> Column:
    return F.length(text) - F.length(F.regexp_replace(text, pattern, ""))


def text_features(docs: DataFrame, key: str, text: str, lang: str, carry: bool = False) -> DataFrame:
    """One row a row of ``docs``: key, lang, the base counts, a count for each class, common words with counts.

    Null text has no words; null lang stays null.  With ``carry`` the row itself goes along as ``row``.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    row = [F.struct(*[F.col(c) for c in docs.columns]).alias("row")] * carry
    base = docs.select(F.col(key).alias("key"), F.col(lang).alias("lang"), body.alias("body"), *row)
    also = ["row"] * carry
    # a one-element explode keeps the words from being worked out again where they are used
    split = base.select("key", "lang", *also, F.explode(F.array(F.struct("body", words_of(F.col("body")).alias("words")))).alias("t")).select("key", "lang", *also, "t.body", "t.words")
    plain = F.col("body")
    for c in SYMBOLS:
        plain = F.replace(plain, F.lit(c), F.lit(""))
    lines = F.filter(F.split("body", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    hits = F.filter("words", lambda w: F.lower(w).isin(*COMMON_WORDS))
    counted = let(F.transform(hits, lambda w: F.lower(w)), lambda h: F.transform(F.array_distinct(h), lambda w: F.struct(w.alias("word"), (F.size(h) - F.size(F.array_remove(h, w))).alias("n"))))
    wide = (F.octet_length("body") - F.length("body")).cast("long")
    out = split.select(
        "key", "lang", *also,
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        (F.octet_length("body") - F.octet_length(plain)).cast("long").alias("n_symbols"),
        let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        repeated_window_words(F.col("words")).cast("long").alias("n_repeat_words"),
        F.length("body").cast("long").alias("n_chars"),
        _removed(F.col("body"), r"\p{Lu}+").cast("long").alias("upper"),
        _removed(F.col("body"), r"[0-9]+").cast("long").alias("digit"),
        _removed(F.col("body"), r"\p{P}+").cast("long").alias("punctuation"),
        _removed(F.col("body"), r"\p{S}+").cast("long").alias("symbol"),
        wide.alias("wide"),
        counted.alias("common"),
    )
    space = F.col("n_chars") - F.col("word_chars")
    return out.withColumn("space", space).withColumn("other", F.greatest(F.lit(0), F.col("word_chars") - F.col("upper") - F.col("digit") - F.col("punctuation") - F.col("symbol")))


def js_term(p: Column, q: Column) -> Column:
    """What one cell adds to twice the Jensen-Shannon divergence in bits."""
    m = (p + q) / 2
    return F.when(p > 0, p * F.log2(p / m)).otherwise(F.lit(0.0)) + F.when(q > 0, q * F.log2(q / m)).otherwise(F.lit(0.0))


def _distance(twice: Column) -> Column:
    return F.sqrt(F.greatest(F.lit(0.0), twice / 2))


def divergence(features: DataFrame, most_languages: int = 10_000) -> DataFrame:
    """``features`` with class_distance and word_distance to the references of the language.

    The references are sums over all rows of the language (null is one of its own, apart
    from the empty string), one row a language; up to ``most_languages`` of them, which is
    checked, are broadcast, more are joined by a shuffle.  A histogram without entries has
    distance null.
    """
    group = F.coalesce(F.concat(F.lit("="), "lang"), F.lit("null"))
    mark = features.withColumns({"_lang": group, "_classes": sum((F.col(c) for c in CLASSES[1:]), F.col(CLASSES[0])), "_hits": F.aggregate("common", F.lit(0).cast("long"), lambda a, x: a + x["n"])})
    classes = mark.groupBy("_lang").agg(F.sum("_classes").alias("_all"), *[F.sum(c).alias(f"_ref_{c}") for c in CLASSES])
    sums = mark.select("_lang", F.explode("common").alias("c")).groupBy("_lang", "c.word").agg(F.sum("c.n").alias("n"))
    words = sums.groupBy("_lang").agg(F.map_from_entries(F.collect_list(F.struct("word", "n"))).alias("_ref"), F.sum("n").alias("_ref_hits"))  # at most the common words
    refs = written(classes.join(words, "_lang", "left"), "references")
    if refs.count() <= most_languages:  # then at most that many rows with the common words each
        refs = F.broadcast(refs)
    both = mark.join(refs, "_lang", "left")
    by_class = sum((js_term(F.col(c) / F.col("_classes"), F.col(f"_ref_{c}") / F.col("_all")) for c in CLASSES[1:]), js_term(F.col(CLASSES[0]) / F.col("_classes"), F.col(f"_ref_{CLASSES[0]}") / F.col("_all")))
    cells = F.transform("common", lambda x: F.struct((x["n"] / F.col("_hits")).alias("p"), (F.coalesce(F.element_at("_ref", x["word"]), F.lit(0)) / F.col("_ref_hits")).alias("q")))
    # cells that the text lacks add their share of the reference, all together
    by_word = let(cells, lambda cs: F.aggregate(cs, F.lit(0.0), lambda a, x: a + js_term(x["p"], x["q"])) + F.greatest(F.lit(0.0), 1 - F.aggregate(cs, F.lit(0.0), lambda a, x: a + x["q"])))
    out = both.withColumns({"class_distance": F.when(F.col("_classes") > 0, _distance(by_class)), "word_distance": F.when(F.col("_hits") > 0, _distance(by_word))})
    return out.select(*features.columns, F.col("_hits").alias("n_common"), "class_distance", "word_distance")


def judge_quality(docs: DataFrame, key: str, text: str, lang: str, *, min_words: int = 10, max_repeat_percent: int = 20, guard_words: int = 50, guard_common: int = 30, max_class_distance: float = 0.25, max_word_distance: float = 0.75, carry: bool = False) -> DataFrame:
    """Rows (key, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, distances, base_failed, kept).

    base_failed: fewer than ``min_words`` words, or more than ``max_repeat_percent`` of
    them in repeated five-word windows.  kept: not base_failed, and neither distance over
    its limit; the class histogram counts from ``guard_words`` words on, the word
    histogram from ``guard_common`` common words on.  Every row of ``docs`` gives one row;
    with ``carry`` the row itself goes along as ``row``, so that nothing is joined back.
    """
    far = divergence(written(text_features(docs, key, text, lang, carry), "features"))
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat_percent * F.col("n_words"))
    odd = ((F.col("n_words") >= guard_words) & (F.coalesce("class_distance", F.lit(0.0)) > max_class_distance)) | ((F.col("n_common") >= guard_common) & (F.coalesce("word_distance", F.lit(0.0)) > max_word_distance))
    return far.select(F.col("key").alias(key), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_common", "class_distance", "word_distance", failed.alias("base_failed"), (~failed & ~odd).alias("kept"), *["row"] * carry)
