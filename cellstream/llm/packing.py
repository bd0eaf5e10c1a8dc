"""Best-fit packing of token sequences with Martello-Toth dominance reduction.

Lengths are whole numbers up to the capacity, so an instance of any size is a histogram
with at most ``capacity`` entries.  The reduction and the best-fit pass work on that
histogram on the driver and give *patterns* (lengths of one sequence) with the number
of sequences each is used for; both are bounded by the capacity, not by the rows.
Pieces then find their places in parallel from their rank among pieces of their length.
"""

from __future__ import annotations

import bisect
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import SlotTable, gathered, word_codec
from .encoding import batches
from .storage import written

_CHUNKS: dict[str, tuple[SlotTable, np.ndarray, np.ndarray]] = {}


class _Stock:
    """Lengths in stock, with counts, ordered."""

    def __init__(self, counts: dict[int, int]):
        self.left = {k: n for k, n in counts.items() if n}
        self.keys = sorted(self.left)

    def take(self, length: int, n: int) -> None:
        self.left[length] -= n
        if not self.left[length]:
            del self.left[length]
            self.keys.pop(bisect.bisect_left(self.keys, length))

    def at_most(self, size: int, without: Counter) -> int | None:
        """The greatest length up to ``size`` with stock beyond what ``without`` claims."""
        i = bisect.bisect_right(self.keys, size) - 1
        while i >= 0 and self.left[self.keys[i]] <= without[self.keys[i]]:
            i -= 1
        return self.keys[i] if i >= 0 else None

    def least(self, n: int, without: Counter, above: int = 0) -> list[int]:
        """The n least lengths greater than ``above``, with repeats."""
        out: list[int] = []
        for k in self.keys[bisect.bisect_right(self.keys, above) :]:
            out += [k] * min(n - len(out), self.left[k] - without[k])
            if len(out) >= n:
                break
        return out


def _dominating(stock: _Stock, top: int, capacity: int) -> tuple[int, ...] | None:
    """The set with ``top`` that dominates every other set with it, if one of at most three lengths does.

    All lengths in stock count, greater ones too, so the answer holds whatever stays open.
    """
    used = Counter([top])
    room = capacity - top
    k = stock.at_most(room, used)
    if k is None:
        return (top,)
    two = stock.least(2, used)
    if k == room or len(two) < 2 or sum(two) > room:
        return (top, k)
    three = stock.least(3, used)
    b = stock.at_most(room - k, used + Counter([k]))
    if b is None or (len(three) == 3 and sum(three) <= room):
        return None
    big = stock.least(2, used, above=b)
    return (top, k, b) if len(big) < 2 or sum(big) > room else None


def dominance_reduction(counts: dict[int, int], capacity: int) -> tuple[list[tuple[tuple[int, ...], int]], dict[int, int]]:
    """Sets of one to three lengths that dominate every other set with their first length.

    A set dominates another if the other's lengths can be put into places of the set's
    lengths.  For a length L and the room R beside it, fixed are: L alone if nothing
    fits; L with the greatest length k that fits, if k fills R or no two others fit; L, k
    and the greatest length b that fits beside both, if no third fits and every pair that
    fits has a member of at most b.  Lengths are tried from the greatest down; those that
    none of these settles stay open and are tried again after a pass that fixed anything,
    since a smaller stock may settle them.  What is left in stock is the reduced instance.
    """
    stock, fixed = _Stock(counts), []
    moved = True
    while moved:
        moved = False
        for top in reversed(stock.keys.copy()):
            while top in stock.left and (group := _dominating(stock, top, capacity)):
                need = Counter(group)
                n = min(stock.left[x] // m for x, m in need.items())
                for x, m in need.items():
                    stock.take(x, n * m)
                fixed.append((group, n))
                moved = True
    return fixed, dict(stock.left)


def best_fit(counts: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Best-fit decreasing over a histogram: every length goes to the open sequences with the least room that takes it.

    Sequences with the same lengths are one group, so each step settles a length or a
    whole group; there are at most about two groups for each length.
    """
    rooms: list[int] = []
    groups: dict[int, list[list]] = {}

    def put(room: int, pattern: tuple[int, ...], n: int) -> None:
        if room not in groups:
            bisect.insort(rooms, room)
            groups[room] = []
        groups[room].append([pattern, n])

    for length in sorted(counts, reverse=True):
        n = counts[length]
        while n:
            i = bisect.bisect_left(rooms, length)
            if i < len(rooms):
                room = rooms[i]
                pattern, have = groups[room][-1]
                used = min(n, have)
                if used == have:
                    groups[room].pop()
                    if not groups[room]:
                        del groups[room]
                        rooms.pop(i)
                else:
                    groups[room][-1][1] -= used
                put(room - length, (*pattern, length), used)
                n -= used
                continue
            per = capacity // length
            if n >= per:
                put(capacity - per * length, (length,) * per, n // per)
                n %= per
            else:
                put(capacity - n * length, (length,) * n, 1)
                n = 0
    return [(tuple(p), n) for room in rooms for p, n in groups[room]]


def fullest_fit(counts: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit by sequence: each is opened by the greatest length left and takes the lengths that leave it the least room.

    Which sums the stock can make is a set of bits, one shift for each length and copy;
    among equal sums greater lengths go first.  A pattern is used while its lengths last,
    so there are a few patterns for each length, whatever the counts.
    """
    stock, patterns = _Stock(counts), []
    while stock.keys:
        top = stock.keys[-1]
        room = capacity - top
        mask = (1 << (room + 1)) - 1
        sums, steps = 1, []
        for x in stock.keys[: bisect.bisect_right(stock.keys, room)]:
            for _ in range(min(stock.left[x] - (x == top), room // x)):
                more = sums | (sums << x) & mask
                if more == sums:
                    break
                steps.append((x, sums))
                sums = more
        at, pattern = sums.bit_length() - 1, [top]
        for x, before in reversed(steps):
            if at >= x and before >> (at - x) & 1:
                pattern.append(x)
                at -= x
        need = Counter(pattern)
        n = min(stock.left[x] // m for x, m in need.items())
        for x, m in need.items():
            stock.take(x, n * m)
        patterns.append((tuple(pattern), n))
    return patterns


def pack_histogram(counts: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns and how many sequences use each: dominance reduction, then best fit of the rest.

    Best fit by length comes first; only if it needs more sequences than the tokens ask
    for is best fit by sequence tried as well, and the one with fewer sequences taken.
    """
    fixed, rest = dominance_reduction(counts, capacity)
    packed = best_fit(rest, capacity)
    used = sum(n for _, n in packed)
    if used > -(-sum(x * n for x, n in rest.items()) // capacity):
        other = fullest_fit(rest, capacity)
        if sum(n for _, n in other) < used:
            packed = other
    return fixed + packed


def place_pieces(pieces: DataFrame, keys: list[str], length: str, capacity: int, rows_per_bucket: int = 1_000_000) -> DataFrame:
    """``pieces`` with sequence_id and offset; ``length`` must lie between 1 and ``capacity``.

    ``pieces`` should be a written table.  A piece's rank among those of its length is
    its rank within a hashed bucket plus the totals of the buckets before, so that a
    length which a third of all rows share is still ranked in many tasks.  Ties of all
    ``keys`` are broken arbitrarily but once.
    """
    spark = pieces.sparkSession
    n = pieces.count()
    buckets = max(16, -(-n // rows_per_bucket))
    hashed = written(pieces.withColumn("_b", F.pmod(F.xxhash64(*keys), F.lit(buckets)).cast("int")).withColumn("_rank", F.row_number().over(Window.partitionBy("_b", length).orderBy(*keys)) - 1), "ranked")
    totals = hashed.groupBy("_b", length).agg(F.count(F.lit(1)).alias("_n"))
    before = totals.withColumn("_before", F.sum("_n").over(Window.partitionBy(length).orderBy("_b")) - F.col("_n")).drop("_n")
    counts = {int(r[0]): int(r[1]) for r in totals.groupBy(length).agg(F.sum("_n")).collect()}  # at most ``capacity`` rows
    places, base = [], 0
    filled: Counter = Counter()
    for pattern, times in pack_histogram(counts, capacity):
        offset = 0
        for x, m in sorted(Counter(pattern).items(), reverse=True):
            places.append((x, filled[x], filled[x] + m * times, m, base, offset))
            filled[x] += m * times
            offset += m * x
        base += times
    shape = "_len int, _lo long, _hi long, _m int, _base long, _off long"
    slots = spark.createDataFrame(pd.DataFrame(places or [(0, 0, 0, 1, 0, 0)], columns=[c.split()[0] for c in shape.split(", ")]), shape)
    ranked = hashed.join(before, ["_b", length]).withColumn("_rank", F.col("_rank") + F.col("_before"))
    # slots: at most about two patterns for each length, a few lengths in each, whatever the rows
    out = ranked.join(F.broadcast(slots), (F.col(length) == F.col("_len")) & (F.col("_rank") >= F.col("_lo")) & (F.col("_rank") < F.col("_hi")))
    return out.select(
        *pieces.columns,
        (F.col("_base") + F.expr("(_rank - _lo) div _m")).alias("sequence_id"),
        (F.col("_off") + F.expr("(_rank - _lo) % _m") * F.col(length)).cast("long").alias("offset"),
    )


def token_pieces(df: DataFrame, key: str, text: str, tokenizer_file: str, capacity: int = 2048, *, end_id: int = 0, batch_chars: int = 8_000_000, keep: int = 150_000) -> DataFrame:
    """Pieces of every text: (key, piece, start, length, ids_crc32), the last one perhaps short.

    A text's ids are those of the word-level vocabulary without special tokens, then
    ``end_id``; null counts as empty and so gives the single id.  Chunks between white
    space are encoded once a batch.  Repeated rows give repeated pieces.
    """

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        codec = word_codec(tokenizer_file)
        if tokenizer_file not in _CHUNKS:
            _CHUNKS[tokenizer_file] = SlotTable(keep), np.zeros(0, np.int32), np.zeros(1, np.int64)
        table, ids, cuts = _CHUNKS[tokenizer_file]
        slots = table.slots
        for frame in frames:
            texts, names, rows = frame["body"].tolist(), frame["key"].tolist(), []
            for lo, hi in batches(texts, batch_chars):
                marked = [np.fromiter(map(slots.__getitem__, codec.chunks(t)), np.int64) for t in texts[lo:hi]]
                known = len(cuts) - 1
                if len(slots) > known:
                    new_ids, new_cuts = codec.encode(list(slots)[known:])
                    ids, cuts = np.concatenate((ids, new_ids)), np.concatenate((cuts, new_cuts[1:] + len(ids)))
                for k, m in enumerate(marked, lo):
                    raw = np.append(gathered(ids, cuts, m), np.int32(end_id)).astype("<u4").tobytes()
                    total = len(raw) // 4
                    for p, at in enumerate(range(0, total, capacity)):
                        part = raw[4 * at : 4 * (at + capacity)]
                        rows.append((names[k], p, at, len(part) // 4, zlib.crc32(part)))
                table.trim()
                cuts = cuts[: table.keep + 1]
                ids = ids[: cuts[-1]]
            _CHUNKS[tokenizer_file] = table, ids, cuts
            yield pd.DataFrame(rows, columns=["key", "piece", "start", "length", "ids_crc32"])

    small = df.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("body"))
    return small.mapInPandas(run, "key long, piece int, start long, length long, ids_crc32 long").withColumnRenamed("key", key)


def pack_documents(df: DataFrame, key: str, text: str, tokenizer_file: str, capacity: int = 2048) -> DataFrame:
    """Every piece of every text with its sequence and offset; sequences hold at most ``capacity`` tokens.

    An empty table gives no rows; rows that repeat a key are packed as rows of their own.
    """
    pieces = written(token_pieces(df, key, text, tokenizer_file, capacity), "pieces")
    return place_pieces(pieces, [key, "piece", "start", "ids_crc32"], "length", capacity)
