"""Near-duplicate classes by DartMinHash signatures, banded joining and exact checks.

Darts fall on every element of a text's weighted shingle set as a Poisson process: the
hash of the element gives the times between its darts, a dart's place among the
coordinates is hashed as well, and each coordinate keeps its earliest dart.  Two sets
agree on a coordinate with a chance equal to their weighted Jaccard similarity.  Only
darts up to a time that fills all coordinates are thrown, so the work is about linear in
the set and in the signature, not in their product.

Texts that are equal form one class at once.  The rest meet in bands of the signature;
in a few bands each member of a bucket is compared with the bucket's least member only,
which settles groups of near copies in linear work.  Where a bucket of any band then
still holds several classes, the members outside the least member's class are compared
with all members of other classes, block by block: a block is one task's work, its
comparisons are matrix products, and only links that join classes leave it.
All links are checked by the exact similarity of the shingle sets.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .encoding import batches
from .skew import join_hot, join_salted, whole_groups
from .storage import forget, written

ROWS, BANDS, WIDTH = 6, 40, 5
#: Throwing the darts of a text takes memory as this many characters do.
_DARTS = 6000
#: Elements of the sets that stand in the rows of a cell of comparisons; twice as many stand in its columns.
_CELL = 1_000_000
_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE = _mix(np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15))
_BASE = _U(0x5851F42D4C957F2D)
_INVERSE = _U(pow(int(_BASE), -1, 1 << 64))
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> list[np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64."""
    if len(_POWERS[0]) < n:
        with np.errstate(over="ignore"):
            for k, x in enumerate((_BASE, _INVERSE)):
                _POWERS[k] = np.concatenate((np.ones(1, np.uint64), np.cumprod(np.full(n, x, np.uint64))))
    return _POWERS


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words (between ASCII white space) of all texts end to end, and each text's word count."""
    raw = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    space = (raw == 32) | ((raw >= 9) & (raw <= 13))
    begins = np.flatnonzero(~space & np.append(True, space[:-1]))
    ends = np.flatnonzero(space & ~np.append(True, space[:-1]))
    up, down = _powers(len(raw) + 1)
    with np.errstate(over="ignore"):
        sums = np.cumsum(_BYTE[raw] * up[: len(raw)])
        hashes = (sums[ends - 1] - sums[begins] + _BYTE[raw[begins]] * up[begins]) * down[begins] if len(begins) else np.zeros(0, np.uint64)
    stops = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
    upto = np.searchsorted(begins, stops)
    return _mix(hashes), np.diff(np.append(0, upto))


def shingle_sets(texts: list[bytes], width: int = WIDTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingles of all texts, sorted within each text, how often each occurs, and the set sizes.

    A text with fewer than ``width`` words has one shingle of all its words; one without
    words has none.
    """
    words, counts = word_hashes(texts)
    begins = np.concatenate(([0], np.cumsum(counts)[:-1])).astype(np.int64)
    n = np.where(counts >= width, counts - width + 1, (counts > 0).astype(np.int64))
    owner = np.repeat(np.arange(len(texts)), n)
    first = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n) + begins[owner]
    shingles = np.zeros(len(owner), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(width):
            there = k < counts[owner]
            at = np.where(there, first + k, 0)
            shingles = np.where(there, _mix(shingles * _BASE + (words[at] if len(words) else shingles) + _U(k + 1)), shingles)
    order = np.lexsort((shingles, owner))
    shingles, owner = shingles[order], owner[order]
    new = np.append(True, (shingles[1:] != shingles[:-1]) | (owner[1:] != owner[:-1]))[: len(owner)]
    times = np.diff(np.append(np.flatnonzero(new), len(owner)))
    return shingles[new], times, np.bincount(owner[new], minlength=len(texts))


def _unit(x: np.ndarray) -> np.ndarray:
    return ((x >> _U(11)).astype(np.float64) + 0.5) * 2.0**-53


def dart_signatures(elements: np.ndarray, weights: np.ndarray, sizes: np.ndarray, length: int) -> np.ndarray:
    """Signatures [set, coordinate] of weighted sets that lie end to end; an empty set's is all zero.

    Each element's weight axis is cut into unit cells (the last may be partly inside);
    every cell throws its darts by itself, so an element of greater weight keeps the
    darts of a smaller one.
    """
    n = len(sizes)
    owner = np.repeat(np.arange(n), sizes)
    whole = np.maximum(1, np.ceil(weights)).astype(np.int64)
    total = np.bincount(owner, weights=weights, minlength=n)
    with np.errstate(divide="ignore"):
        horizon = np.where(total > 0, length * (np.log(length) + 2.0) / np.maximum(total, 1e-300), 0.0)
    cell_of = np.repeat(np.arange(len(elements)), whole)
    cell = np.arange(len(cell_of)) - np.repeat(np.cumsum(whole) - whole, whole)
    best_time = np.full(n * length, np.inf)
    best_dart = np.zeros(n * length, np.uint64)
    with np.errstate(over="ignore"):
        seeds = _mix(elements[cell_of] + _mix(cell.astype(np.uint64) + _U(1)))
    until, owners, inside = horizon[owner[cell_of]], owner[cell_of], weights[cell_of] - cell

    def land(key: np.ndarray, clock: np.ndarray, owners: np.ndarray, inside: np.ndarray) -> None:
        place = _mix(key ^ _U(0xA5A5A5A5A5A5A5A5))
        hit = _unit(_mix(place)) < inside  # darts beside the weight miss
        spot, when, dart = owners[hit] * length + (place[hit] % _U(length)).astype(np.int64), clock[hit], key[hit]
        better = when < best_time[spot]
        spot, when, dart = spot[better], when[better], dart[better]
        np.minimum.at(best_time, spot, when)
        lead = best_time[spot] == when
        best_dart[spot[lead]] = dart[lead]

    def keys_of(seeds: np.ndarray, step) -> np.ndarray:
        with np.errstate(over="ignore"):
            return _mix(seeds + np.asarray(step, np.uint64) * _U(0x9E3779B97F4A7C15))

    def throw(cells: np.ndarray, until: np.ndarray) -> None:
        """Darts of the cells up to their times: many at once in rows of equal width, the rest one by one."""
        width = np.where(until < 4, 0, 1 << np.ceil(np.log2(np.maximum(until + 4 * np.sqrt(until), 1))).astype(np.int64))
        clock, step = np.zeros(len(cells)), width.copy()
        for w in np.unique(width[width > 0]):
            alike = np.flatnonzero(width == w)
            for lo in range(0, len(alike), max(1, 500_000 // int(w))):
                some = alike[lo : lo + max(1, 500_000 // int(w))]
                key = keys_of(seeds[cells[some]][:, None], np.arange(1, w + 1))
                when = np.cumsum(-np.log(_unit(key)), axis=1)
                clock[some] = when[:, -1]
                i, j = np.nonzero(when <= until[some][:, None])
                land(key[i, j], when[i, j], owners[cells[some]][i], inside[cells[some]][i])
        while len(cells):
            step = step + 1
            key = keys_of(seeds[cells], step)
            clock = clock - np.log(_unit(key))
            go = clock <= until
            cells, until, clock, step = cells[go], until[go], clock[go], step[go]
            land(key[go], clock, owners[cells], inside[cells])

    throw(np.arange(len(seeds)), until)
    again = horizon
    while (empty := np.flatnonzero((np.isinf(best_time).reshape(n, length)).any(1) & (total > 0))).size:
        again = again * 2  # throw once more, further, for the few sets that are not full
        some = np.flatnonzero(np.isin(owners, empty))
        throw(some, again[owners[some]])
    return best_dart.reshape(n, length)


def _elements(texts: list[bytes], width: int, weighted: bool) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct elements of every text, end to end, and how many each text has.

    Unweighted they are the shingles.  Weighted, a shingle that occurs c times gives c
    elements, so the weighted similarity of two texts is that of their plain sets.
    """
    shingles, times, sizes = shingle_sets(texts, width)
    if not weighted or not (times > 1).any():
        return shingles, sizes
    owner = np.repeat(np.repeat(np.arange(len(texts)), sizes), times)
    copy = np.arange(len(owner)) - np.repeat(np.cumsum(times) - times, times)
    with np.errstate(over="ignore"):
        spread = np.where(copy > 0, _mix(np.repeat(shingles, times) + copy.astype(np.uint64) * _BASE), np.repeat(shingles, times))
    return spread[np.lexsort((spread, owner))], np.bincount(owner, minlength=len(texts))


def _sketches(docs: DataFrame, weighted: bool, rows: int, bands: int, width: int) -> DataFrame:
    """Rows (key, same, n, flags, bands): text digest, total weight, one bit of every coordinate, band hashes."""
    length = rows * bands

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            texts = frame["body"].tolist()
            for lo, hi in batches(texts, 1_000_000, _DARTS):
                part = [bytes(t) for t in texts[lo:hi]]
                elements, times, sizes = shingle_sets(part, width)
                if not weighted:
                    times = np.ones_like(times)
                signature = dart_signatures(elements, times.astype(float), sizes, length)
                total = np.bincount(np.repeat(np.arange(len(part)), sizes), weights=times, minlength=len(part)).astype(np.int64)
                with np.errstate(over="ignore"):
                    band = np.zeros((len(part), bands), np.uint64)
                    for r in range(rows):
                        band = _mix(band * _BASE + signature[:, r::rows])
                    band = _mix(band + np.arange(1, bands + 1, dtype=np.uint64))
                bits = np.packbits(((signature >> _U(40)) & _U(1)).astype(np.uint8), axis=1)
                yield pd.DataFrame({
                    "key": frame["key"].iloc[lo:hi].array, "same": [hashlib.md5(t).digest() for t in part], "n": total,
                    "flags": [x.tobytes() for x in bits], "bands": [b if n else b[:0] for b, n in zip(band.view(np.int64), sizes, strict=True)],
                })

    return docs.mapInPandas(run, "key long, same binary, n long, flags binary, bands array<long>")


def _sets(docs: DataFrame, width: int, weighted: bool) -> DataFrame:
    """Rows (key, set): the sorted elements of each text, as the bytes of 64-bit numbers."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            texts = frame["body"].tolist()
            for lo, hi in batches(texts, 1_000_000):
                elements, sizes = _elements([bytes(t) for t in texts[lo:hi]], width, weighted)
                yield pd.DataFrame({"key": frame["key"].iloc[lo:hi].array, "set": [x.tobytes() for x in np.split(elements, np.cumsum(sizes)[:-1])]})

    return docs.mapInPandas(run, "key long, set binary")


def _alike(n_a: np.ndarray, n_b: np.ndarray, flags_a: np.ndarray, flags_b: np.ndarray, limit: int, similarity: float) -> np.ndarray:
    """Which pairs pass the test of weights and signature bits, that no linked pair fails."""
    near = np.minimum(n_a, n_b) >= np.maximum(n_a, n_b) * (similarity - 1e-9)
    return near & (np.bitwise_count(flags_a ^ flags_b).sum(-1) <= limit)


def _words(column: pd.Series) -> np.ndarray:
    """Rows of 64-bit words from byte strings of equal length."""
    raw = np.frombuffer(b"".join(map(bytes, column)), np.uint8).reshape(len(column), -1)
    return np.ascontiguousarray(np.pad(raw, ((0, 0), (0, -raw.shape[1] % 8)))).view(np.uint64)


def _is_link(shared: np.ndarray, both: np.ndarray, similarity: float) -> np.ndarray:
    hundred = round(similarity * 100)
    return shared * 100 >= (both - shared) * hundred


def star_links(stars: DataFrame, first: DataFrame, bodies: DataFrame, similarity: float, limit: int, width: int, weighted: bool) -> DataFrame:
    """The pairs (a, b) of ``stars``, a written table, whose exact similarity is at least ``similarity``.

    A centre b may have very many a; its marks and its set are copied for every few
    thousand of them, so that no task meets all.
    """
    total = stars.count()
    marks_of = lambda k: first.select(F.col("key").alias(k), F.col("flags").alias(f"flags_{k}"), F.col("n").alias(f"n_{k}"))

    def near(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            if len(f):
                ok = _alike(f["n_a"].to_numpy(), f["n_b"].to_numpy(), _words(f["flags_a"]), _words(f["flags_b"]), limit, similarity)
                yield f.loc[ok, ["a", "b"]]

    marked = join_salted(stars, marks_of("b"), "b", total).join(marks_of("a"), "a")
    pairs = written(marked.mapInPandas(near, "a long, b long"), "pairs")
    wanted = pairs.select(F.col("a").alias("key")).union(pairs.select(F.col("b").alias("key"))).distinct()
    sets = written(_sets(bodies.join(wanted, "key"), width, weighted), "sets")
    own, other = (sets.select(F.col("key").alias(k), F.col("set").alias(f"set_{k}")) for k in ("a", "b"))

    def linked(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            ok = []
            for x, y in zip(f["set_a"], f["set_b"], strict=True):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                ok.append(bool(_is_link(len(np.intersect1d(x, y, assume_unique=True)), len(x) + len(y), similarity)))
            yield f.loc[np.array(ok, bool), ["a", "b"]]

    both = join_salted(join_salted(pairs, other, "b", total), own, "a", total)
    links = written(both.mapInPandas(linked, "a long, b long"), "links")
    forget(pairs, sets)
    return links


def _forest(linked: np.ndarray, rows: np.ndarray, columns: np.ndarray) -> list[tuple[int, int]]:
    """Of the links [row, column] of members of the classes ``rows`` and ``columns`` those that join classes, and as few."""
    _, at = np.unique(np.concatenate((rows, columns)), return_inverse=True)
    root, down = np.arange(at.max(initial=-1) + 1), at[len(rows) :]
    out = []
    for i in np.flatnonzero(linked.any(1)):
        to = np.flatnonzero(linked[i])
        roots, where = np.unique(root[down[to]], return_index=True)
        mine = root[at[i]]
        for r, w in zip(roots, where, strict=True):
            if r != mine:
                out.append((int(i), int(to[w])))
                root[root == r] = mine
    return out


def _shared(rows: list[np.ndarray], columns: list[np.ndarray], width: int = 2048) -> np.ndarray:
    """How many elements each row set shares with each column set, by products of 0/1 matrices ``width`` elements wide."""
    sizes = np.array([len(x) for x in (*rows, *columns)])
    values = np.concatenate((*rows, *columns))
    _, at, times = np.unique(values, return_inverse=True, return_counts=True)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    often = times[at] > 1
    at, owner = np.unique(at[often], return_inverse=True)[1], owner[often]
    out = np.zeros((len(rows), len(columns)), np.float32)
    order = np.argsort(at, kind="stable")
    at, owner = at[order], owner[order]
    for lo in range(0, int(at.max(initial=-1)) + 1, width):
        i, j = np.searchsorted(at, (lo, lo + width))
        dense = np.zeros((len(sizes), min(width, int(at[-1]) + 1 - lo)), np.float32)
        dense[owner[i:j], at[i:j] - lo] = 1
        out += dense[: len(rows)] @ dense[len(rows) :].T
    return out.astype(np.int64)


def block_links(rest: DataFrame, first: DataFrame, bodies: DataFrame, similarity: float, limit: int, width: int, weighted: bool, block: tuple[int, int]) -> DataFrame:
    """Links between members of different classes of the buckets ``rest`` (band, key, n, own, main), a written table.

    Members outside the bucket's main class (about ``block[0]`` and a million elements a
    block at most) face all its members (twice to four times as many a block).  Signature
    bits come first; sets are sent only for members that have a partner by these.  Pairs
    are never rows.
    """
    outside = F.col("own") != F.col("main")
    sizes = rest.groupBy("band").agg(F.count(F.lit(1)).alias("size"), F.sum("n").alias("n"), F.sum(outside.cast("long")).alias("aside"), F.sum(F.when(outside, F.col("n"))).alias("n_aside"))
    parts = sizes.filter("aside > 0").select("band", "size", F.expr(f"cast(greatest(aside div {block[0]}, n_aside div {_CELL}) + 1 as int)").alias("down"), F.expr(f"cast(greatest(size div {block[1]}, n div {2 * _CELL}) + 1 as int)").alias("across"))
    parts = written(parts, "parts")
    placed = join_hot(rest, parts, "band", "size", rest.count())
    slot = lambda name, salt: F.pmod(F.xxhash64("key", F.lit(salt)), F.col(name)).cast("int")
    every = lambda name: F.explode(F.sequence(F.lit(0), F.col(name) - 1))
    rows = placed.filter(outside).select("band", slot("down", 1).alias("i"), every("across").alias("j"), F.lit(0).alias("side"), "key", "own")
    columns = placed.select("band", every("down").alias("i"), slot("across", 2).alias("j"), F.lit(1).alias("side"), "key", "own")
    cells = written(rows.unionByName(columns), "cells")
    cell = ["band", "i", "j"]

    def kept(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, cuts in whole_groups(frames, cell):
            side, own, n = (frame[c].to_numpy() for c in ("side", "own", "n"))
            flags = _words(frame["flags"])
            good = np.zeros(len(frame), bool)
            tops = np.array([np.count_nonzero(side[lo:hi] == 0) for lo, hi in zip(cuts, cuts[1:], strict=False)], np.int64)
            many = (np.diff(cuts) - tops)[np.repeat(np.arange(len(tops)), tops)]  # rows come before columns in a cell
            begins = np.repeat(cuts[:-1] + tops, tops)
            a = np.flatnonzero(side == 0)
            stops = np.cumsum(many)
            lo = 0
            while lo < len(a):  # about a million comparisons at once
                hi = max(lo + 1, int(np.searchsorted(stops, (stops[lo - 1] if lo else 0) + 1_000_000)))
                x = np.repeat(a[lo:hi], many[lo:hi])
                y = np.arange(len(x)) - np.repeat(np.cumsum(many[lo:hi]) - many[lo:hi], many[lo:hi]) + np.repeat(begins[lo:hi], many[lo:hi])
                apart = own[x] != own[y]
                x, y = x[apart], y[apart]
                ok = _alike(n[x], n[y], flags[x], flags[y], limit, similarity)
                good[x[ok]] = good[y[ok]] = True
                lo = hi
            yield frame.loc[good, [*cell, "side", "key", "own"]]

    marks = first.select("key", "flags", "n")
    near = cells.join(marks, "key").repartition(*cell).sortWithinPartitions(*cell, "side")
    found = written(near.mapInPandas(kept, "band long, i int, j int, side int, key long, own long"), "near")
    sets = written(_sets(bodies.join(found.select("key").distinct(), "key"), width, weighted), "sets")

    def linked(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, cuts in whole_groups(frames, cell, 2000):
            links = []
            side, own, key = (frame[c].to_numpy() for c in ("side", "own", "key"))
            held = [np.frombuffer(x, np.uint64) for x in frame["set"]]
            n = np.array([len(x) for x in held])
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                mid = lo + np.count_nonzero(side[lo:hi] == 0)
                if lo < mid < hi:
                    link = _is_link(_shared(held[lo:mid], held[mid:hi]), n[lo:mid, None] + n[None, mid:hi], similarity) & (own[lo:mid, None] != own[None, mid:hi])
                    links += [(key[lo + x], key[mid + y]) for x, y in _forest(link, own[lo:mid], own[mid:hi])]
            yield pd.DataFrame(links, columns=["a", "b"])

    near = found.join(sets, "key").repartition(*cell).sortWithinPartitions(*cell, "side")
    links = written(near.mapInPandas(linked, "a long, b long"), "late")
    forget(parts, cells, found, sets)
    return links


def near_duplicates(docs: DataFrame, key: str, text: str, *, similarity: float = 0.8, weighted: bool = True, rows: int = ROWS, bands: int = BANDS, width: int = WIDTH, early: int = 6, block: tuple[int, int] = (512, 2048)) -> DataFrame:
    """Rows (key, class_id, keep) for every row of ``docs``.

    Two texts are linked if the Jaccard similarity of their ``width``-word shingles, by
    the times each occurs if ``weighted``, is at least ``similarity``; classes are the
    connected components, named by their least key; ``keep`` marks one row of each.
    Keys are whole numbers and should be unique: rows that repeat a key share its class
    and its mark; rows without a key have no class and are kept.  Null text counts as
    empty; texts without words are linked to equal texts only.  With the defaults a
    pair at the limit misses all bands with a chance of about 5e-6.  ``block`` bounds
    what one task compares and changes no result.
    """
    columns = [F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).cast("binary").alias("body")]
    base = docs.filter(F.col(key).isNotNull()).select(*columns)
    marks = written(_sketches(base, weighted, rows, bands, width), "marks")
    heads = marks.groupBy("same").agg(F.min("key").alias("head"), F.count(F.lit(1)).alias("size"))
    member = written(join_hot(marks.select("key", "same"), heads, "same", "size", marks.count()).select("key", "head"), "member")
    first = written(marks.join(member.filter("key = head").select("key").distinct(), "key", "left_semi").dropDuplicates(["key"]), "first")
    forget(marks)
    buckets = first.select("key", "n", F.posexplode("bands").alias("place", "band"))
    shared = buckets.groupBy("band").agg(F.min("key").alias("least"), F.count(F.lit(1)).alias("size")).filter("size > 1")
    meets = written(join_hot(buckets, written(shared, "shared"), "band", "size", bands * first.count()), "meets")
    bodies = base.join(first.select("key"), "key", "left_semi")
    limit = _flag_limit(rows * bands, similarity)
    # a few bands first: they settle most of a group of near copies, at a few pairs a member
    stars = written(meets.filter(f"key <> least and place < {early}").select(F.col("key").alias("a"), F.col("least").alias("b")).distinct(), "stars")
    links = star_links(stars, first, bodies, similarity, limit, width, weighted)
    classes = written(connected_components(links, "a", "b"), "classes")
    # then all bands, where a bucket still holds several classes
    tied = written(meets.join(classes.withColumnRenamed("node", "key"), "key", "left").select("band", "key", "n", "size", F.coalesce("component", "key").alias("own")), "tied")
    mains = tied.groupBy("band").agg(F.min_by("own", "key").alias("main"), F.max("own").alias("most"), F.min("own").alias("fewest"), F.max("size").alias("size")).filter("most <> fewest").select("band", "main", "size")
    rest = written(join_hot(tied.select("band", "key", "n", "own"), written(mains, "mains"), "band", "size", tied.count()).select("band", "key", "n", "own", "main"), "rest")
    late = block_links(rest, first, bodies, similarity, limit, width, weighted, block)
    forget(stars, meets, tied, rest)
    class_of = lambda k, own: classes.select(F.col("node").alias(k), F.col("component").alias(own))
    joined = late.join(class_of("a", "own_a"), "a", "left").join(class_of("b", "own_b"), "b", "left").select(F.coalesce("own_a", "a").alias("a"), F.coalesce("own_b", "b").alias("b")).distinct()
    merged = connected_components(written(joined, "joined"), "a", "b").select(F.col("node").alias("component"), F.col("component").alias("into"))
    final = classes.select(F.col("node").alias("head"), "component")
    alone = merged.join(final, merged["component"] == final["head"], "left_anti").select(F.col("component").alias("head"), "component")
    final = written(final.unionByName(alone), "final")
    into = final.groupBy("component").agg(F.count(F.lit(1)).alias("size")).join(merged, "component", "left").select("component", "size", F.coalesce("into", "component").alias("class_id"))
    final = join_hot(final, into, "component", "size", final.count()).select("head", "class_id")
    named = member.groupBy("head").agg(F.count(F.lit(1)).alias("size")).join(final, "head", "left").select("head", "size", F.coalesce("class_id", "head").alias("class_id"))
    out = join_hot(member, written(named, "named"), "head", "size", member.count())
    out = out.select(F.col("key").alias(key), "class_id", (F.col("key") == F.col("class_id")).alias("keep"))
    return out.unionByName(docs.filter(F.col(key).isNull()).select(F.col(key).cast("long").alias(key), F.lit(None).cast("long").alias("class_id"), F.lit(True).alias("keep")))


def _flag_limit(length: int, similarity: float) -> int:
    """Bits that may differ at the similarity, six standard deviations allowed."""
    p = (1 - similarity) / 2
    return int(length * p + 6 * (length * p * (1 - p)) ** 0.5)
