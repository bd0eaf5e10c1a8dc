"""Byte-pair merges by a hierarchical-bitmap rank queue, and the encoders built on it.

All pre-tokens of a batch lie end to end as one linked list of symbols.  A bucket for
each merge rank holds the list positions whose pair has this rank, and a three-level
bitmap over the ranks gives the lowest rank with a bucket by find-first-set.  A bucket
is taken at once: entries that no longer hold are skipped, of overlapping pairs every
second one from the left is merged, and the pairs that arise go into their buckets.
The work grows with the number of merges, not with the square of a pre-token's length.
"""

from __future__ import annotations

import base64
import json
import unicodedata
from collections import defaultdict
from functools import lru_cache

import numpy as np

#: No merge.
NONE = np.int32(2**31 - 1)
_DENSE = 512


def _sorted_set(a: np.ndarray) -> np.ndarray:
    a = np.sort(a)
    return a[np.append(True, a[1:] != a[:-1])]


class RankBitmap:
    """Set of small integers; ``first`` finds the least one by find-first-set on 64-bit words."""

    def __init__(self, size: int):
        self.levels = []
        while True:
            size = -(-size // 64)
            self.levels.append([0] * max(size, 1))
            if size <= 1:
                break

    def add(self, i: int) -> None:
        for words in self.levels:
            i, bit = divmod(i, 64)
            was = words[i]
            words[i] = was | 1 << bit
            if was:
                return

    def discard(self, i: int) -> None:
        for words in self.levels:
            i, bit = divmod(i, 64)
            words[i] &= ~(1 << bit)
            if words[i]:
                return

    def first(self) -> int:
        """The least member, or -1."""
        if not self.levels[-1][0]:
            return -1
        i = 0
        for words in reversed(self.levels):
            w = words[i]
            i = i * 64 + (w & -w).bit_length() - 1
        return i


class Merges:
    """Merge rules (left, right) -> (rank, result) with vectorised lookup and encoding."""

    def __init__(self, rules: list[tuple[int, int, int, int]]):
        order = np.array(sorted(((a << 32) | b, rank, out) for a, b, rank, out in rules), np.int64).reshape(-1, 3)
        self.keys = np.ascontiguousarray(order[:, 0])
        self.ranks = order[:, 1].astype(np.int32)
        self.size = int(self.ranks.max(initial=0)) + 1
        self.result = np.zeros(self.size, np.int32)
        self.result[self.ranks] = order[:, 2]
        self.dense = np.full((_DENSE, _DENSE), NONE, np.int32)
        a, b = self.keys >> 32, self.keys & 0xFFFFFFFF
        low = (a < _DENSE) & (b < _DENSE)
        self.dense[a[low], b[low]] = self.ranks[low]

    def lookup(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        low = (a < _DENSE) & (b < _DENSE)
        if low.all():
            return self.dense[a, b]
        out = np.full(len(a), NONE, np.int32)
        if low.any():
            out[low] = self.dense[a[low], b[low]]
        rest = np.flatnonzero(~low)
        want = (a[rest].astype(np.int64) << 32) | b[rest]
        at = np.searchsorted(self.keys, want)
        at[at == len(self.keys)] = 0
        hit = self.keys[at] == want
        out[rest[hit]] = self.ranks[at[hit]]
        return out

    def encode(self, tok: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Merge the sequences that begin at ``starts`` (not empty) in ``tok``; ids and new starts."""
        n = len(tok)
        if not n or not len(self.keys):
            return tok, starts
        tok = tok.astype(np.int32)
        nxt = np.arange(1, n + 1, dtype=np.int32)
        prv = np.arange(-1, n - 1, dtype=np.int32)
        nxt[np.append(starts[1:], n) - 1] = -1
        prv[starts] = -1
        rank = np.full(n, NONE, np.int32)
        inner = np.flatnonzero(nxt >= 0)
        rank[inner] = self.lookup(tok[inner], tok[inner + 1])
        bits, buckets = RankBitmap(self.size), {}

        def push(at: np.ndarray, r: np.ndarray) -> None:
            if len(at) == 1:
                heads, cuts = r, [0, 1]
            else:
                order = np.argsort(r, kind="stable")
                at, r = at[order], r[order]
                new = np.flatnonzero(r[1:] != r[:-1]) + 1
                cuts = [0, *new.tolist(), len(r)]
                heads = r[cuts[:-1]]
            for k, x in enumerate(heads.tolist()):
                part = at[cuts[k] : cuts[k + 1]]
                if x in buckets:
                    buckets[x].append(part)
                else:
                    buckets[x] = [part]
                    bits.add(x)

        some = np.flatnonzero(rank != NONE)
        if len(some):
            push(some.astype(np.int32), rank[some])
        while (r := bits.first()) >= 0:
            bits.discard(r)
            parts = buckets.pop(r)
            at = parts[0] if len(parts) == 1 else _sorted_set(np.concatenate(parts))
            at = at[rank[at] == r]  # the rest is stale
            if not len(at):
                continue
            if len(at) > 1 and (chain := at[1:] == nxt[at[:-1]]).any():
                head = np.append(True, ~chain)
                place = np.arange(len(at))
                at = at[(place - np.maximum.accumulate(np.where(head, place, 0))) % 2 == 0]
            gone = nxt[at]
            after = nxt[gone]
            tok[at] = self.result[r]
            nxt[at] = after
            rank[gone] = NONE
            tok[gone] = -1
            prv[after[after >= 0]] = at[after >= 0]
            before = prv[at]
            ends = after < 0
            if ends.any():
                rank[at[ends]] = NONE
            left = np.concatenate((at[~ends], before[before >= 0]))
            if len(left) > 1:
                left = _sorted_set(left)
            if len(left):
                found = self.lookup(tok[left], tok[nxt[left]])
                rank[left] = found
                hit = found != NONE
                if hit.any():
                    push(left[hit], found[hit])
        kept = tok >= 0
        return tok[kept], np.concatenate(([0], np.cumsum(kept)))[starts]


def flat(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all parts end to end, and where each begins."""
    lengths = np.fromiter(map(len, parts), np.int64, len(parts))
    return np.frombuffer(b"".join(parts), np.uint8), np.concatenate(([0], np.cumsum(lengths)))[:-1].astype(np.int64)


class RankCodec:
    """Byte-level BPE over a rank file (base64 token, rank)."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.ids = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.bytes_of = {i: t for t, i in self.ids.items()}
        rules = []
        for whole, rank in self.ids.items():
            for cut in range(1, len(whole)):
                a, b = self.ids.get(whole[:cut]), self.ids.get(whole[cut:])
                if a is not None and b is not None:
                    rules.append((a, b, rank, rank))
        self.merges = Merges(rules)
        self.single = np.array([self.ids[bytes([i])] for i in range(256)], np.int32)

    def encode(self, parts: list[bytes]) -> list[list[int]]:
        """Ids of every pre-token; a pre-token that is a token itself is that token."""
        out: list = [[self.ids[p]] if p in self.ids else None for p in parts]
        rest = [i for i, x in enumerate(out) if x is None and parts[i]]
        if rest:
            raw, starts = flat([parts[i] for i in rest])
            ids, starts = self.merges.encode(self.single[raw], starts)
            ids, cuts = ids.tolist(), [*starts.tolist(), len(ids)]
            for k, i in enumerate(rest):
                out[i] = ids[cuts[k] : cuts[k + 1]]
        return [x or [] for x in out]


def _byte_letters() -> dict[int, str]:
    """The printable character that byte-level vocabularies write for each byte."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}


class WordCodec:
    """Lower-cased word BPE with an end-of-word suffix, read from a tokenizer JSON file."""

    def __init__(self, path: str):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, vocab = spec["model"], spec["model"]["vocab"]
        end = model["end_of_word_suffix"]
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        ids, byte = [], _byte_letters()
        for rank, (a, b) in enumerate(pairs):
            ids.append((vocab[a], vocab[b], rank, vocab[a + b]))
        self.merges = Merges(ids)
        self.inner = np.array([vocab[byte[i]] for i in range(256)], np.int32)
        self.last = np.array([vocab[byte[i] + end] for i in range(256)], np.int32)
        rule = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]
        self.find = regex.compile(rule).findall
        self.odd = regex.compile(r"[\x1c-\x1f]").search
        self.space = regex.compile(r"[^\s]+|[\x1c-\x1f]+").findall
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None

    def chunks(self, text: str) -> list[str]:
        """Stretches between white space; merges never reach across it."""
        if self.odd(text):  # str.split takes these for white space, the vocabulary does not
            import regex

            return regex.findall(r"(?:[^\s]|[\x1c-\x1f])+", text)
        return text.split()

    def _pieces(self, chunk: str) -> list[str]:
        if not chunk.isascii():
            chunk = unicodedata.normalize("NFC", chunk)
            chunk = "".join(map(str.lower, chunk)) if "Σ" in chunk else chunk.lower()
        else:
            chunk = chunk.lower()
        return [chunk] if chunk.isalpha() and chunk.isascii() else self.find(chunk)

    def encode(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all chunks end to end and the place where each chunk's begin (with the end appended)."""
        slot: defaultdict = defaultdict()
        slot.default_factory = slot.__len__
        rows, sizes = [], []
        for chunk in chunks:
            if "<|" in chunk and self.cut:
                own = []
                for piece in self.cut.split(chunk):
                    own += [piece] if piece in self.special else self._pieces(piece)
            else:
                own = self._pieces(chunk)
            rows += map(slot.__getitem__, own)
            sizes.append(len(own))
        pieces = list(slot)
        if not pieces:
            return np.zeros(0, np.int32), np.zeros(len(chunks) + 1, np.int64)
        raw, starts = flat([p.encode() for p in pieces])
        ends = np.append(starts[1:], len(raw)) - 1
        tok = self.inner[raw]
        tok[ends] = self.last[raw[ends]]
        ids, cuts = self.merges.encode(tok, starts)
        cuts = np.append(cuts, len(ids))
        if self.special:
            for content, i in self.special.items():
                if content in slot:  # its string stands for one id
                    at = slot[content]
                    ids[cuts[at]] = i
                    lengths = np.diff(cuts)
                    lengths[at] = 1
                    ids = np.concatenate((ids[: cuts[at] + 1], ids[cuts[at + 1] :]))
                    cuts = np.concatenate(([0], np.cumsum(lengths)))
        rows = np.array(rows, np.int64)
        lengths = np.diff(cuts)
        row_cut = np.concatenate(([0], np.cumsum(lengths[rows])))
        return gathered(ids, cuts, rows), row_cut[np.concatenate(([0], np.cumsum(sizes))).astype(np.int64)]


def gathered(ids: np.ndarray, cuts: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """The stretches ids[cuts[r]:cuts[r + 1]] of all rows r, end to end."""
    lengths = cuts[rows + 1] - cuts[rows]
    ends = np.cumsum(lengths)
    total = int(ends[-1]) if len(ends) else 0
    return ids[np.repeat(cuts[rows] - (ends - lengths), lengths) + np.arange(total)]


class SlotTable:
    """Strings to slots: the first ``keep`` stay between batches, later ones for one batch."""

    def __init__(self, keep: int):
        self.keep, self.slots = keep, defaultdict()
        self.slots.default_factory = self.slots.__len__

    def trim(self) -> None:
        """Forget what came after the first ``keep``."""
        for _ in range(len(self.slots) - self.keep):
            self.slots.popitem()


@lru_cache(maxsize=4)
def rank_codec(path: str) -> RankCodec:
    return RankCodec(path)


@lru_cache(maxsize=4)
def word_codec(path: str) -> WordCodec:
    return WordCodec(path)
