"""Language-model scores by context-tree weighting over bytes.

A text is the byte string of its lower-cased words, each followed by a space, and a line
feed at the end.  Every byte is eight binary decisions; for each decision a tree of the
preceding bytes (up to ``DEPTH``) holds zero and one counts from the training texts.  The
prediction mixes the Krichevsky-Trofimov estimates of all depths with the weights that
context-tree weighting gives them after the training texts; a context that training never
saw hands down the mixture above it.

What is gathered from the corpus grows with it and stays distributed: counts of byte
strings of length ``DEPTH`` + 1 and of words, packed by block of texts and by the three
bytes before the last.  A group of strings that is too large for a task is split by one
byte of context more, as often as needed; the driver combines only the nodes above the
groups, at most 255 for each context of two bytes and each longer one that was split.  Each block is given the scores of just the strings
and words it holds, so nothing that grows is broadcast.

Texts are dealt to their blocks twice, to be counted and to be scored, each time as
compressed chunks.  A block is counted by one task, wherever the readers cut its file, so
each of its strings is listed once and its score is sent once.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .langid import held_out
from .neardup import word_hashes
from .storage import written

DEPTH = 6
_END = b"\n"
#: Bytes of context by which strings are grouped at first, and entries of a packed row at most.
_GROUPED, _ROW = 3, 1024
_STEP = 1 << 20


def _grams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The strings of DEPTH + 1 bytes that end at each coded byte, as integers, and the count of coded bytes a text."""
    pad = _END * DEPTH
    parts = [pad + t + (b" " if t else b"") + _END for t in texts]
    sizes = np.fromiter(map(len, parts), np.int64, len(parts)) - DEPTH
    raw = np.frombuffer(b"".join(parts), np.uint8)
    gram = np.zeros(len(raw) - DEPTH, np.uint64)
    for k in range(DEPTH + 1):
        gram <<= np.uint64(8)
        gram |= raw[k : len(raw) - DEPTH + k]
    keep = np.ones(len(raw), bool)
    begins = np.cumsum(sizes + DEPTH) - (sizes + DEPTH)
    for k in range(DEPTH):
        keep[begins + k] = False
    return gram[keep[DEPTH:]], sizes


def _plain(text: bytes) -> bytes:
    """The lower-cased words, one space between them."""
    return b" ".join(text.lower().split())


def _chunks(lengths: np.ndarray, size: int = _STEP) -> Iterator[tuple[int, int]]:
    begin = held = 0
    for i, n in enumerate(lengths):
        if held and held + n > size:
            yield begin, i
            begin, held = i, 0
        held += n
    if begin < len(lengths):
        yield begin, len(lengths)


def _bundle(rows: pa.RecordBatch) -> bytes:
    """Rows (key, out, body) as one compressed binary, with the words of the bodies only."""
    body = pa.array([_plain(t) for t in rows.column("body").to_pylist()], pa.binary())
    made = pa.RecordBatch.from_arrays([rows.column("key"), rows.column("out"), body], names=["key", "out", "body"])
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, made.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", 1))) as stream:
        stream.write_batch(made)
    return sink.getvalue().to_pybytes()


def _unbundle(raw: bytes) -> tuple[pa.ChunkedArray, np.ndarray, list[bytes]]:
    """Keys, whether they are held out, and bodies."""
    rows = pa.ipc.open_stream(raw).read_all()
    return rows["key"], rows["out"].to_numpy(), rows["body"].to_pylist()


def _pack(x: np.ndarray) -> bytes:
    """64-bit numbers by byte planes, which compress well for sorted or small ones."""
    return zlib.compress(np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes(), 1)


def _unpack(raw: bytes, kind) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(zlib.decompress(raw), np.uint8).reshape(8, -1).T).view(kind).ravel()


def _fixed(x: np.ndarray) -> np.ndarray:
    """Numbers in steps of 2^-24, without sign: at most 3e-8 off."""
    return np.round(np.abs(x) * (1 << 24)).astype(np.int64)


def _context(items: np.ndarray, depth: int) -> np.ndarray:
    """The ``depth`` bytes before the last."""
    return (items >> np.uint64(8) & np.uint64((1 << 8 * depth) - 1)).astype(np.int64)


def _packed(items: np.ndarray, seen: np.ndarray, prefix: np.ndarray) -> list[tuple[int, int, bytes, bytes]]:
    """Rows (prefix, n, items, seen) of sorted items, one or more for each prefix."""
    order = np.lexsort((items, prefix))
    items, seen, prefix = items[order], seen[order].astype(np.int64), prefix[order]
    new = np.append(True, prefix[1:] != prefix[:-1])[: len(prefix)]
    at = np.arange(len(prefix))
    new |= (at - np.maximum.accumulate(np.where(new, at, 0))) % _ROW == 0
    cuts = np.append(np.flatnonzero(new), len(prefix))
    return [(int(prefix[lo]), int(hi - lo), _pack(items[lo:hi]), _pack(seen[lo:hi])) for lo, hi in zip(cuts, cuts[1:], strict=False)]


class _Tally:
    """Strings and words of one block so far, with the counts of training texts; a run of them is merged into the one before once it has half its size."""

    def __init__(self):
        self.parts: tuple[list, list] = ([], [])

    def add(self, texts: list[bytes], out: bool) -> None:
        for kind, items in enumerate((_grams(texts)[0], word_hashes(texts)[0])):
            unique, n = _counted(items)
            self.parts[kind].append((unique, np.zeros_like(n) if out else n))
            self.merge(kind)

    def merge(self, kind: int, last: bool = False) -> None:
        runs = self.parts[kind]
        while len(runs) > 1 and (last or len(runs[-2][0]) <= 2 * len(runs[-1][0])):
            small, large = sorted((runs.pop(), runs.pop()), key=lambda x: len(x[0]))
            runs.append(_joined(*large, *small))

    def rows(self, block: int) -> pd.DataFrame:
        out = []
        for kind in (0, 1):
            self.merge(kind, last=True)
            items, seen = self.parts[kind].pop()
            share = (items >> np.uint64(8 * (1 - kind))).astype(np.uint8) & np.uint8(7)  # of the nearest byte, or of the hash: a part of the prefix
            for k in range(8):
                own = share == k
                some = items[own]
                prefix = (some & np.uint64(255)).astype(np.int64) if kind else _context(some, _GROUPED)
                out += [(kind, *r) for r in _packed(some, seen[own], prefix)]
        made = pd.DataFrame(out, columns=["kind", "prefix", "n", "items", "seen"])
        made.insert(0, "block", block)
        return made


def _counted(items: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct items, sorted, and how often each occurs."""
    items = np.sort(items)
    new = np.flatnonzero(np.append(True, items[1:] != items[:-1])[: len(items)])
    return items[new], np.diff(np.append(new, len(items)))


def _joined(items: np.ndarray, n: np.ndarray, some: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two runs of distinct items, sorted, as one, with the sums of their counts."""
    at = np.searchsorted(items, some)
    known = at < len(items)
    known[known] = items[at[known]] == some[known]
    n = n.copy()
    n[at[known]] += m[known]
    return np.insert(items, at[~known], some[~known]), np.insert(n, at[~known], m[~known])


_ROWS = "block long, kind byte, prefix long, n long, items binary, seen binary"


def packed_texts(docs: DataFrame) -> DataFrame:
    """Rows (block, texts) of (block, key, out, body): runs of texts of one block, some ``_STEP`` bytes each, compressed together."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, lengths = batch.column("block").to_numpy(), pc.binary_length(batch.column("body")).to_numpy()
            cuts = [0, *(np.flatnonzero(ids[1:] != ids[:-1]) + 1).tolist(), len(ids)] if len(ids) else [0]
            spans = [(lo + a, lo + b) for lo, hi in zip(cuts, cuts[1:], strict=False) for a, b in _chunks(lengths[lo:hi])]
            texts = [_bundle(batch.slice(lo, hi - lo)) for lo, hi in spans]
            yield pa.RecordBatch.from_arrays([pa.array([ids[lo] for lo, _ in spans], pa.int64()), pa.array(texts, pa.binary())], names=["block", "texts"])

    return docs.select("block", "key", "out", "body").mapInArrow(run, "block long, texts binary")


def block_counts(texts: DataFrame) -> DataFrame:
    """Rows (block, kind, prefix, n, items, seen): strings (kind 0) and words (kind 1, by 64-bit hash) of every block, and how often training texts hold them.

    The items of a row share a prefix: the ``_GROUPED`` bytes before the last, or eight bits of
    the hash.  No block has an item twice.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        tally = _Tally()
        for raw in pdf["texts"]:
            _, held, bodies = _unbundle(raw)
            for out in (False, True):
                if some := [t for t, x in zip(bodies, held, strict=True) if x == out]:
                    tally.add(some, out)
        return tally.rows(int(pdf["block"].iloc[0]))

    return texts.groupBy("block").applyInPandas(run, _ROWS)


def split_rows(rows: DataFrame, depth: int) -> DataFrame:
    """Rows of strings dealt anew by ``depth`` bytes of context."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            out = []
            for block, raw, seen in zip(frame["block"], frame["items"], frame["seen"], strict=True):
                items = _unpack(raw, np.uint64)
                out += [(block, 0, *r) for r in _packed(items, _unpack(seen, np.int64), _context(items, depth))]
            yield pd.DataFrame(out, columns=["block", "kind", "prefix", "n", "items", "seen"])

    return rows.mapInPandas(run, _ROWS)


def dealt_groups(counts: DataFrame, limit: int) -> DataFrame:
    """``counts`` with depth and group; no group of one context has more than ``limit`` entries unless ``DEPTH`` bytes name it.

    Contexts with more are split by the next byte.  There are fewer of them than entries
    divided by ``limit``; their numbers are held by the driver.
    """
    spark = counts.sparkSession
    words, now, done = counts.filter("kind = 1").withColumn("depth", F.lit(0)), counts.filter("kind = 0"), []
    total = counts.agg(F.sum("n")).first()[0] or 0
    for depth in range(_GROUPED, DEPTH + 1):
        large = now.groupBy("prefix").agg(F.sum("n").alias("all")).filter(F.col("all") > limit).select("prefix")
        names = [r["prefix"] for r in large.collect()] if depth < DEPTH else []
        if not names:
            done.append(now.withColumn("depth", F.lit(depth)))
            break
        hot = F.broadcast(spark.createDataFrame([(x,) for x in names], "prefix long"))
        done.append(now.join(hot, "prefix", "left_anti").select(*counts.columns).withColumn("depth", F.lit(depth)))
        now = written(split_rows(now.join(hot, "prefix", "left_semi").select(*counts.columns), depth + 1), "split")
    out = words
    for part in done:
        out = out.unionByName(part)
    return out.withColumn("group", F.pmod(F.xxhash64("kind", "depth", "prefix"), F.lit(max(8, -(-total // limit)))))


def _kt(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov probability of a zeros and b ones."""
    return _lgamma_half(a) + _lgamma_half(b) - _lgamma_one(a + b) - np.log(np.pi)


def _stirling(x: np.ndarray) -> np.ndarray:
    """Log gamma for x > 0, shifted to where the series is exact to double precision."""
    shift = np.zeros_like(x)
    y = x.copy()
    for _ in range(8):
        low = y < 9
        shift += np.where(low, np.log(np.where(low, y, 1.0)), 0)
        y = np.where(low, y + 1, y)
    inv = 1 / y
    return (y - 0.5) * np.log(y) - y + 0.9189385332046727 + inv * (1 / 12 - inv**2 * (1 / 360 - inv**2 * (1 / 1260 - inv**2 / 1680))) - shift


def _lgamma_half(n: np.ndarray) -> np.ndarray:
    return _stirling(n + 0.5)


def _lgamma_one(n: np.ndarray) -> np.ndarray:
    return _stirling(n + 1.0)


def _decisions(byte: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each byte its eight decision nodes (1 to 255) and bits."""
    shift = np.arange(7, -1, -1).astype(np.uint64)
    bits = byte[:, None] >> shift & np.uint64(1)
    nodes = np.uint64(1) << np.arange(8).astype(np.uint64) | byte[:, None] >> (shift + np.uint64(1))
    return nodes, bits


class Level:
    """Nodes of one depth: keys (context << 8 | decision node), counts, log weighted probability of everything below."""

    def __init__(self, keys: np.ndarray, zeros: np.ndarray, ones: np.ndarray, below: np.ndarray | None):
        self.keys = keys
        self.zeros, self.ones = zeros.astype(float), ones.astype(float)
        own = _kt(self.zeros, self.ones)
        self.weighted = own if below is None else np.logaddexp(own, below) - np.log(2)
        self.ratio = None if below is None else np.exp(np.clip(own - below, -700, 700))

    def up(self, context_bytes: int) -> Level:
        """The level above, whose contexts lack the farthest of ``context_bytes`` bytes."""
        mask = np.uint64((1 << 8 * context_bytes) - 1)
        keys, back = np.unique(self.keys & mask, return_inverse=True)
        total = lambda x: np.bincount(back, weights=x, minlength=len(keys))
        return Level(keys, total(self.zeros), total(self.ones), total(self.weighted))

    def mix(self, keys: np.ndarray, bits: np.ndarray, upper: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each key: the node's own estimate of the bit (that from above if it is unknown), and its weight against what lies below."""
        if not len(self.keys):
            return upper, np.zeros(len(keys))
        at = np.searchsorted(self.keys, keys)
        at[at == len(self.keys)] = 0
        known = self.keys[at] == keys
        n1 = np.where(bits == 1, self.ones[at], self.zeros[at])
        estimate = np.where(known, (n1 + 0.5) / (self.ones[at] + self.zeros[at] + 1), upper)
        return estimate, np.where(known & (self.ratio is not None), 0.0 if self.ratio is None else self.ratio[at], 0.0)


def leaves(grams: np.ndarray, seen: np.ndarray) -> Level:
    """The deepest level from strings and counts."""
    use = seen > 0
    grams, seen = grams[use], seen[use]
    nodes, bits = _decisions(grams & np.uint64(255))
    keys = ((grams >> np.uint64(8))[:, None] << np.uint64(8) | nodes).ravel()
    unique, back = np.unique(keys, return_inverse=True)
    n = np.repeat(seen, 8).astype(float)
    ones = np.bincount(back, weights=n * bits.ravel(), minlength=len(unique))
    return Level(unique, np.bincount(back, weights=n, minlength=len(unique)) - ones, ones, None)


def tree(grams: np.ndarray, seen: np.ndarray, top: int) -> list[Level]:
    """Levels from depth DEPTH up to depth ``top``."""
    levels = [leaves(grams, seen)]
    for depth in range(DEPTH, top, -1):
        levels.append(levels[-1].up(depth))
    return levels


def log_probability(grams: np.ndarray, levels: list[Level]) -> np.ndarray:
    """Log2 probability of each string's last byte after the bytes before it; levels run from the deepest to the root."""
    nodes, bits = _decisions(grams & np.uint64(255))
    nodes, bits = nodes.ravel(), bits.ravel()
    contexts = np.repeat(grams >> np.uint64(8), 8)
    path, estimate = [], np.full(len(nodes), 0.5)
    for depth, level in enumerate(reversed(levels)):
        keys = (contexts & np.uint64((1 << 8 * depth) - 1)) << np.uint64(8) | nodes
        estimate, ratio = level.mix(keys, bits, estimate)
        path.append((estimate, ratio))
    mixed = path[-1][0]
    for estimate, ratio in reversed(path[:-1]):
        mixed = (ratio * estimate + mixed) / (ratio + 1)
    return np.log2(mixed).reshape(-1, 8).sum(1)


def upper_levels(rows: pd.DataFrame) -> list[Level]:
    """The levels above the groups, deepest first, from summed nodes (level, node, zeros, ones, below) for which all children are known."""
    held = {int(d): [tuple(part[c].to_numpy() for c in ("node", "zeros", "ones", "below"))] for d, part in rows.groupby("level")}
    out: list[Level] = []
    for depth in range(max(held, default=-1), -1, -1):
        keys, zeros, ones, below = (np.concatenate(x) for x in zip(*held[depth], strict=True))
        unique, back = np.unique(keys.astype(np.uint64), return_inverse=True)
        out.append(Level(unique, *(np.bincount(back, weights=x, minlength=len(unique)) for x in (zeros, ones, below))))
        if depth:
            mask = np.uint64((1 << 8 * depth) - 1)
            held.setdefault(depth - 1, []).append((out[-1].keys & mask, out[-1].zeros, out[-1].ones, out[-1].weighted))
    return out


def _gathered(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct items of the rows with summed counts, and for every entry of the rows which one it is."""
    items = np.concatenate([_unpack(x, np.uint64) for x in pdf["items"]])
    seen = np.concatenate([_unpack(x, np.int64) for x in pdf["seen"]])
    unique, back = np.unique(items, return_inverse=True)
    return unique, np.bincount(back, weights=seen, minlength=len(unique)).astype(np.int64), back


def item_values(dealt: DataFrame) -> DataFrame:
    """Rows (block, kind, items, value): bits of the last byte of every string in fixed-point steps, and the count of every word, for each block that holds it."""
    spark = dealt.sparkSession

    def tops(pdf: pd.DataFrame) -> pd.DataFrame:
        depth = int(pdf["depth"].iloc[0])
        items, seen, _ = _gathered(pdf)
        level = tree(items, seen, depth)[-1]
        nodes = level.keys & np.uint64((1 << 8 * depth) - 1)
        unique, back = np.unique(nodes, return_inverse=True)
        sums = {c: np.bincount(back, weights=x, minlength=len(unique)) for c, x in (("zeros", level.zeros), ("ones", level.ones), ("below", level.weighted))}
        return pd.DataFrame({"level": depth - 1, "node": unique.astype(np.int64), **sums})

    keys = ["kind", "depth", "group"]
    partial = dealt.filter("kind = 0").groupBy(*keys).applyInPandas(tops, "level int, node long, zeros double, ones double, below double")
    # at most 255 nodes for each of the 65536 contexts of two bytes and each longer one that was split
    nodes = partial.groupBy("level", "node").agg(*[F.sum(c).alias(c) for c in ("zeros", "ones", "below")]).orderBy("level", "node").toPandas()
    shared = spark.sparkContext.broadcast(upper_levels(nodes))

    def score(pdf: pd.DataFrame) -> pd.DataFrame:
        items, seen, back = _gathered(pdf)
        if pdf["kind"].iloc[0]:
            value = seen
        else:
            depth, upper = int(pdf["depth"].iloc[0]), shared.value
            levels = tree(items, seen, depth) + (upper[len(upper) - depth :] if upper else [])
            value = _fixed(np.concatenate([log_probability(items[i : i + 100_000], levels) for i in range(0, len(items), 100_000)]))
        parts = np.split(value[back], np.cumsum(pdf["n"].to_numpy())[:-1])
        return pd.DataFrame({"block": pdf["block"].array, "kind": pdf["kind"].array, "items": pdf["items"].array, "value": [_pack(x) for x in parts]})

    return dealt.groupBy(*keys).applyInPandas(score, "block long, kind byte, items binary, value binary")


def word_totals(dealt: DataFrame) -> tuple[int, int]:
    """Words of the training texts, and how many different ones."""

    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        _, seen, _ = _gathered(pdf)
        return pd.DataFrame({"words": [int(seen.sum())], "kinds": [int((seen > 0).sum())]})

    each = dealt.filter("kind = 1").groupBy("group").applyInPandas(count, "words long, kinds long")
    return tuple(each.agg(F.coalesce(F.sum("words"), F.lit(0)), F.coalesce(F.sum("kinds"), F.lit(0))).first())


def score_texts(docs: DataFrame, key: str, text: str, divisor: int = 7, block_bytes: int = 64_000_000, group_entries: int = 150_000) -> DataFrame:
    """Rows (key, held_out, n_tokens, n_known, train_tokens, base_score, score, bytes, bits_per_byte) for every row.

    Learns from rows that are not held out.  score is the tree's log10 probability of the
    text, base_score that of add-one word frequencies.  Null text counts as empty: one
    end token.  Repeated rows count as often as they occur.  Words are told apart by
    64-bit hashes.  Keys are whole numbers.  ``block_bytes`` and ``group_entries`` bound
    the work of a task and change no result.
    """
    body = F.coalesce(F.col(text), F.lit("")).cast("binary")
    columns = [F.col(key).cast("long").alias("key"), body.alias("body"), held_out(F.col(key), divisor).alias("out")]
    place = [F.col("_metadata.file_path").alias("path"), F.col("_metadata.row_index").alias("at")]
    try:
        small = docs.select(*columns, *place)
    except AnalysisException:  # not rows of files as they are
        small = written(docs.select(*columns), "texts").select("key", "body", "out", *place)
    size, n, n_train = small.agg(F.coalesce(F.sum(F.length("body") + 1), F.lit(0)), F.count(F.lit(1)), F.coalesce(F.sum((~F.col("out")).cast("long")), F.lit(0))).first()
    rows_per_block = max(1, block_bytes * n // max(size, 1))
    placed = small.withColumn("block", F.xxhash64("path", F.expr(f"at div {rows_per_block}L"))).drop("path", "at")
    packed = packed_texts(placed)
    dealt = dealt_groups(written(block_counts(packed), "counts"), group_entries)
    n_words, kinds = word_totals(dealt)
    total, distinct = n_words + n_train, kinds + (n_train > 0)

    def run(texts: pd.DataFrame, given: pd.DataFrame) -> pd.DataFrame:
        rows = {"out": [], "n_tokens": [], "n_known": [], "base_score": [], "score": [], "bytes": []}
        keys = []
        string = (given["kind"] == 0).to_numpy()

        def lookup(rows: pd.DataFrame) -> tuple[pd.Index, np.ndarray]:
            items = np.concatenate([np.zeros(0, np.uint64), *(_unpack(x, np.uint64) for x in rows["items"])])
            return pd.Index(items), np.concatenate([np.zeros(0, np.int64), *(_unpack(x, np.int64) for x in rows["value"])])

        (strings, bits), (hashed, seen) = lookup(given[string]), lookup(given[~string])
        logp = bits / -float(1 << 24)
        del bits
        low = np.log10(1 / (total + distinct + 1))
        for raw in texts["texts"]:
            key, out, plain = _unbundle(raw)
            keys += key.chunks
            grams, sizes = _grams(plain)
            words, n = word_hashes(plain)
            c, ends = seen[hashed.get_indexer(words)].astype(float), n_train
            own = np.repeat(np.arange(len(plain)), n)
            rows["out"] += out.tolist()
            rows["n_tokens"] += (n + 1).tolist()
            rows["n_known"] += (np.bincount(own, weights=c > 0, minlength=len(plain)).astype(np.int64) + (ends > 0)).tolist()
            rows["base_score"] += (np.bincount(own, weights=np.log10(c + 1), minlength=len(plain)) + np.log10(ends + 1) + low * (n + 1)).tolist()
            rows["score"] += (np.add.reduceat(logp[strings.get_indexer(grams)], np.cumsum(sizes) - sizes) * np.log10(2)).tolist()
            rows["bytes"] += sizes.tolist()
        return pd.DataFrame({"key": pa.chunked_array(keys, pa.int64()).to_pandas(integer_object_nulls=True)} | rows)

    values = item_values(dealt)
    scored = packed.groupBy("block").cogroup(values.groupBy("block")).applyInPandas(run, "key long, out boolean, n_tokens long, n_known long, base_score double, score double, bytes long")
    return scored.select(
        F.col("key").alias(key), F.col("out").alias("held_out"), "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), "base_score", "score", "bytes",
        (-F.col("score") / F.log10(F.lit(2.0)) / F.col("bytes")).alias("bits_per_byte"),
    )
