"""I-Match document fingerprints with randomised lexicon subsets, in DataFrame operations only.

A corpus pass counts in how many distinct texts each term occurs.  Terms whose share lies
in a band (an inverse-document-frequency band) form the lexicon.  A text's distinct
lexicon terms, sorted, are hashed once for every randomised subset of the lexicon; the
subsets come in scales of growing sparsity, so that texts with a handful and with
thousands of lexicon terms both have subsets that hold about one of their terms.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .quality import SPACE_RUN, let
from .storage import written

SCALES = (0, 2, 4, 6, 8, 10)
SUBSETS = 12


def terms_of(text: Column) -> Column:
    """64-bit hashes of the distinct lower-cased words."""
    return F.transform(F.array_distinct(F.array_remove(F.split(F.lower(text), SPACE_RUN), "")), lambda w: F.xxhash64(w))


def lexicon(docs: DataFrame, text: str, low: float, high: float) -> DataFrame:
    """Written table (term) of the hashes of terms that occur in more than ``low`` and at most ``high`` of all distinct texts.

    All texts count, copies once, so that many copies do not push their own words out of
    the band.  Every term of the lexicon takes more than low * n of the at most n * (mean
    distinct terms a text) occurrences, so there are fewer than that mean divided by
    ``low`` terms, however large the table is.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    digest = F.unhex(F.sha2(body, 256))
    n = docs.select(digest.alias("digest")).distinct().count()
    words = F.array_distinct(F.array_remove(F.split(F.lower(body), SPACE_RUN), ""))
    texts = docs.select(digest.alias("digest"), F.array_join(words, " ").alias("words")).dropDuplicates(["digest"])  # as text they take less disk than hashes
    terms = texts.select(F.explode(F.split("words", " ")).alias("w")).filter("w <> ''").groupBy(F.xxhash64("w").alias("term")).count()
    return written(terms.filter((F.col("count") > low * n) & (F.col("count") <= high * n) & (F.col("count") > 1)).select("term"), "lexicon")


def lexicon_cells(words: DataFrame) -> tuple[Column, int]:
    """The lexicon as one value, an array of cells of about one term, and the count of cells; a term lies in the cell of its hash."""
    size = max(1, words.count())
    cells = words.groupBy(F.pmod("term", F.lit(size)).alias("cell")).agg(F.collect_list("term").alias("terms"))
    every = words.sparkSession.range(size).withColumnRenamed("id", "cell").join(cells, "cell", "left")
    held = F.struct("cell", F.coalesce("terms", F.array().cast("array<bigint>")).alias("terms"))
    return every.agg(F.transform(F.array_sort(F.collect_list(held)), lambda c: c["terms"])).scalar(), size


def _bucket(base: DataFrame, n: int, rows_per_bucket: int, most_cuts: int = 1000) -> Column:
    """Number of a key's bucket, ascending with the key; -1 for null."""
    parts = max(1, min(most_cuts, n // rows_per_bucket))
    shares = [i / parts for i in range(1, parts)] + [0.0, 1.0]
    cuts = base.agg(F.percentile_approx("key", shares, 20 * most_cuts)).first()[0] or [0, 0]
    least, most, cuts = cuts[-2], cuts[-1], sorted(set(cuts[:-2]))
    longs = lambda values, kind="long": F.array(*[F.lit(str(v)).cast(kind) for v in values]) if values else F.array().cast(f"array<{kind}>")
    first = let(longs(cuts), lambda c: F.size(F.filter(c, lambda x: x <= F.col("key"))))
    within = -(-n // (rows_per_bucket * (len(cuts) + 1)))
    if within <= 1:
        return F.when(F.col("key").isNull(), F.lit(-1)).otherwise(first).cast("long")
    lows, tops = [least, *cuts], [*cuts, most + 1]
    wide = [max(1, (hi - lo) // within) for lo, hi in zip(lows, tops, strict=True)]
    whole = "decimal(20,0)"  # ids may span more than a long holds
    step = let(first, lambda i: F.floor((F.col("key").cast(whole) - F.get(longs(lows, whole), i)) / F.get(longs(wide, whole), i)))
    inside = F.greatest(F.lit(0), F.least(F.lit(within - 1), step.cast("long")))
    return F.when(F.col("key").isNull(), F.lit(-1)).otherwise(first * within + inside).cast("long")


def next_texts(docs: DataFrame, key: str, text: str, rows_per_bucket: int = 2000) -> DataFrame:
    """Rows (key, body, after): the text and that of the next document by descending key, the first's after the last.

    Keys are cut at quantiles, and between these into equal intervals where there are very
    many rows; a bucket is sorted by itself and ends with a guest, the first document of
    the next bucket that has any.  Texts move once.  Keys are whole numbers; null text
    counts as empty, null keys come last; equal keys follow each other by text hash.
    """
    base = docs.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("body"))
    n = docs.count()
    if not n:
        return base.withColumn("after", F.col("body"))
    bucket = _bucket(base, n, max(rows_per_bucket, -(-n // 1_000_000)))  # at most about a million buckets
    order = [F.col("key").desc_nulls_last(), F.xxhash64("body")]
    marked = base.withColumn("bucket", bucket)
    heads = marked.groupBy("bucket").agg(F.max("key").alias("head"))  # one row a bucket
    chain = Window.orderBy("bucket")
    wrap = heads.agg(F.max_by(F.struct("bucket", "head"), "bucket").alias("top"))
    hosts = heads.select("bucket", F.lag("bucket").over(chain).alias("from"), F.lag("head").over(chain).alias("head")).crossJoin(F.broadcast(wrap))
    hosts = hosts.select(F.col("bucket").alias("host"), F.coalesce("from", "top.bucket").alias("bucket"), F.when(F.col("from").isNull(), F.col("top.head")).otherwise(F.col("head")).alias("head"))
    guests = marked.join(F.broadcast(hosts), "bucket").filter(F.col("key").eqNullSafe(F.col("head"))).select("key", "body", F.col("host").alias("bucket"), F.lit(1).alias("guest"))
    both = marked.withColumn("guest", F.lit(0)).unionByName(guests)
    after = F.lead("body").over(Window.partitionBy("bucket").orderBy("guest", *order))
    return both.withColumn("after", after).filter("guest = 0").select("key", "body", "after")


def sketch(terms: Column, scales: tuple[int, ...] = SCALES, subsets: int = SUBSETS) -> Column:
    """Array of scales * subsets strings: 16 hex digits of the hash of the subset's terms, or nothing if it has none.

    A subset of scale s keeps each term with a chance of 2^-s / ``subsets``; subsets of a
    scale are disjoint.  Which terms a subset keeps depends on the terms' hashes only.
    """
    def one(scale: int) -> Column:
        salted = F.transform(terms, lambda t: F.struct(F.pmod(F.xxhash64(t, F.lit(scale)), F.lit(subsets << scale)).alias("g"), t.alias("t")))
        few = F.sort_array(F.filter(salted, lambda x: x["g"] < subsets))

        def cell(few: Column, g: int) -> Column:
            code = lambda own: F.lower(F.lpad(F.hex(F.xxhash64(own)), 16, "0"))
            return let(F.filter(few, lambda x: x["g"] == g), lambda own: F.when(F.size(own) == 0, F.lit("")).otherwise(code(own)))

        def cells(few: Column) -> Column:
            return F.array(*[cell(few, g) for g in range(subsets)])

        return let(few, cells)

    return F.concat(*[one(s) for s in scales])


def lexicon_terms(texts: Column, cells: Column, size: int) -> Column:
    """For each of an array of texts the terms that the lexicon has; each is looked up in its own cell."""
    known = lambda cells: lambda t: F.array_contains(F.get(cells, F.pmod(t, F.lit(size)).cast("int")), t)
    return let(cells, lambda cells: F.transform(texts, lambda t: F.filter(terms_of(t), known(cells))))


def fingerprint(text: Column, terms: Column, scales: tuple[int, ...] = SCALES, subsets: int = SUBSETS) -> Column:
    """Sketch of a text's lexicon terms; a text without any is known by a hash of all of it."""
    whole = F.array(F.concat(F.lit("="), F.substring(F.sha2(text, 256), 1, 16)))
    return F.when(F.size(terms) == 0, whole).otherwise(sketch(terms, scales, subsets))


def likeness(a: Column, b: Column, scales: tuple[int, ...] = SCALES, subsets: int = SUBSETS) -> Column:
    """Between 0 and 1: the greatest share of agreeing subsets of a scale, among those that either text fills.

    Scales of which under half the subsets are filled do not count, unless none has
    more; then all scales count together.  Equal fingerprints have likeness 1; one that
    stands for a whole text is like nothing else.
    """
    def ratio(x: Column, y: Column, least: int) -> Column:
        pairs = F.zip_with(x, y, lambda p, q: F.struct((((p != "") | (q != "")).cast("int")).alias("f"), ((p == q) & (p != "")).cast("int").alias("s")))
        total = F.aggregate(pairs, F.struct(F.lit(0).alias("f"), F.lit(0).alias("s")), lambda m, z: F.struct((m["f"] + z["f"]).alias("f"), (m["s"] + z["s"]).alias("s")))
        return let(total, lambda m: F.when(m["f"] >= least, m["s"] / m["f"]))

    each = [ratio(F.slice(a, k * subsets + 1, subsets), F.slice(b, k * subsets + 1, subsets), (subsets + 1) // 2) for k in range(len(scales))]
    best = F.coalesce(F.greatest(*each), ratio(a, b, 1), F.lit(0.0))
    return F.when(a == b, F.lit(1.0)).when((F.size(a) == 1) | (F.size(b) == 1), F.lit(0.0)).otherwise(best)


def edited_text(body: Column, after: Column) -> Column:
    """The last third (rounded down) of the code points replaced by as many first ones of the next text, or all it has."""
    n = F.length(body)
    third = (n / 3).cast("int")
    return F.concat(F.substr(body, F.lit(1), n - third), F.substr(after, F.lit(1), third))


def fingerprint_documents(docs: DataFrame, key: str, text: str, *, low: float = 0.0005, high: float = 0.05) -> DataFrame:
    """Rows (key, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next) for every row.

    Null text counts as empty.  Equal texts have equal fingerprints, whatever stands
    around them.  An empty table gives no rows; of one document the next is itself.
    """
    cells, size = lexicon_cells(lexicon(docs, text, low, high))
    pairs = next_texts(docs, key, text).withColumn("edited", edited_text(F.col("body"), F.col("after")))
    names = ("body", "edited", "after")
    # explodes of one element keep the arrays from being worked out again where they are used
    found = pairs.withColumn("cells", cells).withColumn("terms", lexicon_terms(F.array(*names), F.col("cells"), size))
    held = found.select("key", *names, F.explode(F.array("terms")).alias("terms"))
    marks = F.struct(*[fingerprint(F.col(c), F.get("terms", i)).alias(c) for i, c in enumerate(names)])
    out = held.select("key", F.length("body").cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"), F.explode(F.array(marks)).alias("m"))
    own, other, after = (F.col(f"m.{c}") for c in names)
    return out.select(
        F.col("key").alias(key), "n_chars", "edited_sha256",
        F.array_join(own, ".").alias("fingerprint"), F.array_join(other, ".").alias("edited_fingerprint"),
        likeness(own, other).alias("near_edited"), likeness(own, after).alias("near_next"),
    )
