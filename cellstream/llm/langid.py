"""Language identification by a linear-chain conditional random field over words.

Every word has affix and character n-gram features (n-grams of its bytes between a begin
and an end mark) and a lexicon feature (the word itself, if the training lexicon has it).
Their learned weights give each label's score for the word; learned transitions tie
neighbouring words; forward-backward gives the label probabilities of every word, so that
code-switched text is labelled word by word.  A text's language is the label with the
greatest mean probability over its words.

Training takes a bounded sample of labelled rows on the driver, ``per_label`` rows of
every label, chosen by a hash of the key; prediction takes every row and the whole text.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .bpe import SlotTable
from .encoding import batches
from .storage import written

_WORD = re.compile(r"[^\W\d_]+").findall
_BITS = 17
#: Labels that a field can have.
_LABELS = 10_000
_MIX = np.uint64(0x9E3779B97F4A7C15)


def words_in(text: str) -> list[str]:
    """Lower-cased runs of letters."""
    return _WORD(text.lower())


def _bucket(x: np.ndarray, kind: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        y = (x.astype(np.uint64) * np.uint64(8) + np.uint64(kind)) * _MIX
        y ^= y >> np.uint64(29)
        y *= np.uint64(0xBF58476D1CE4E5B9)
    return (y >> np.uint64(64 - _BITS)).astype(np.int64)


def ngram_features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Feature buckets of all words end to end, and where each word's begin.

    One to three bytes between the marks; those that touch a mark are the affixes.
    """
    raw = b"".join(b"\x02" + w.encode() + b"\x03" for w in words)
    b = np.frombuffer(raw + b"\0\0", np.uint8).astype(np.int64)
    ends = np.flatnonzero(b == 3)
    lengths = np.diff(np.append(-1, ends))
    n = len(raw)
    one, two, three = b[:n], b[:n] << 8 | b[1 : n + 1], b[:n] << 16 | b[1 : n + 1] << 8 | b[2 : n + 2]
    owner = np.repeat(np.arange(len(words)), lengths)
    place = np.arange(n)
    left = ends[owner] - place
    kinds = [(one, left >= 0, 1), (two, left >= 1, 2), (three, left >= 2, 3)]
    found = np.stack([np.where(ok, _bucket(x, k), 0) for x, ok, k in kinds], 1)  # bucket 0 is kept at weight 0
    return found.reshape(-1), 3 * np.append(0, ends[:-1] + 1)


@dataclass
class Chain:
    """A trained field: labels, feature weights, lexicon scores, transition scores."""

    labels: list[str]
    weights: np.ndarray
    lexicon: dict[str, np.ndarray]
    transitions: np.ndarray

    def emissions(self, words: list[str]) -> np.ndarray:
        """Label scores of each word, without its neighbours."""
        out = np.zeros((len(words), len(self.labels)), np.float32)
        for lo in range(0, len(words), 50_000):
            part = words[lo : lo + 50_000]
            ids, starts = ngram_features(part)
            out[lo : lo + len(part)] = np.add.reduceat(self.weights[ids], starts, axis=0)
        for i, w in enumerate(words):
            if (own := self.lexicon.get(w)) is not None:
                out[i] += own
        return out


def _factors(scores: np.ndarray, transitions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Factors of the labels of each place, and of moves between labels."""
    return np.exp(scores - scores.max(axis=2, keepdims=True)).astype(np.float64), np.exp(transitions - transitions.max()).astype(np.float64)


def stretch_messages(scores: np.ndarray, lengths: np.ndarray, transitions: np.ndarray, owners: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What the rest of its chain tells each stretch: label factors before its first place, and after its last.

    Stretches of one chain follow each other and have the same number in ``owners``.  Each
    stretch is reduced to the matrix that carries a message through it, all stretches at
    once; the messages then pass along the chains.
    """
    n, steps, k = scores.shape
    emit, move = _factors(scores, transitions)
    through = np.zeros((n, k, k))
    through[:, np.arange(k), np.arange(k)] = emit[:, 0]
    for t in range(1, steps):
        on = lengths > t
        some = (through[on] @ move) * emit[on, None, t]
        through[on] = some / some.sum((1, 2), keepdims=True)
    start, end = np.full((n, k), 1 / k), np.ones((n, k))
    for s in range(1, n):
        if owners[s] == owners[s - 1]:
            now = start[s - 1] @ through[s - 1] @ move
            start[s] = now / now.sum()
    for s in range(n - 1, 0, -1):
        if owners[s] == owners[s - 1]:
            back = move @ (through[s] @ end[s])
            end[s - 1] = back / back.sum()
    return start, end


def forward_backward(scores: np.ndarray, lengths: np.ndarray, transitions: np.ndarray, pairs: bool = False, ends: tuple[np.ndarray, np.ndarray] | None = None):
    """Label probabilities [sequence, place, label] of padded sequences; with ``pairs`` also expected transition counts.

    ``ends`` are factors before the first and after the last place, where a sequence is a
    stretch of a longer chain.
    """
    n, steps, k = scores.shape
    emit, move = _factors(scores, transitions)
    before, after = (np.full((n, k), 1 / k), np.ones((n, k))) if ends is None else ends
    ahead = np.zeros((steps, n, k))
    now = emit[:, 0] * before
    now /= now.sum(1, keepdims=True)
    ahead[0] = now
    for t in range(1, steps):
        now = (now @ move) * emit[:, t]
        now /= now.sum(1, keepdims=True)
        ahead[t] = now
    back = np.ones((n, k))
    out = np.zeros((n, steps, k), np.float32)
    counts = np.zeros((k, k))
    for t in range(steps - 1, -1, -1):
        back = np.where((lengths > t + 1)[:, None], back, after)
        joint = ahead[t] * back
        joint /= joint.sum(1, keepdims=True)
        joint[lengths <= t] = 0
        out[:, t] = joint
        behind = emit[:, t] * back
        if pairs and t:
            both = ahead[t - 1][:, :, None] * move[None] * behind[:, None, :]
            both /= both.sum((1, 2), keepdims=True)
            counts += both[lengths > t].sum(0)
        back = behind @ move.T
        back /= back.sum(1, keepdims=True)
    return (out, counts) if pairs else out


def train(samples: list[tuple[str, str]], *, window: int = 24, rounds: int = 40, lexicon_size: int = 2000, seed: int = 7) -> Chain:
    """A field from (text, label) pairs.

    Whole texts are cut into windows; the windows are shuffled and joined in pairs, so
    that the field sees switches between languages and learns what they cost.
    """
    labels = sorted({label for _, label in samples})
    k, code = len(labels), {label: i for i, label in enumerate(labels)}
    slots: dict[str, int] = {}
    pieces: list[tuple[np.ndarray, int]] = []
    tallies: list[dict[str, int]] = [{} for _ in labels]
    for text, label in samples:
        words = words_in(text)
        for w in words:
            tallies[code[label]][w] = tallies[code[label]].get(w, 0) + 1
        ids = np.array([slots.setdefault(w, len(slots)) for w in words], np.int64)
        pieces += [(ids[i : i + window], code[label]) for i in range(0, len(ids), window)]
    if not pieces:
        return Chain(labels, np.zeros((1 << _BITS, k), np.float32), {}, np.zeros((k, k)))
    order = np.random.default_rng(seed).permutation(len(pieces))
    pairs = [(pieces[order[i]], pieces[order[i + 1]] if i + 1 < len(order) else (np.zeros(0, np.int64), 0)) for i in range(0, len(order), 2)]
    lengths = np.array([len(a[0]) + len(b[0]) for a, b in pairs])
    at, gold = np.zeros((len(pairs), 2 * window), np.int64), np.zeros((len(pairs), 2 * window), np.int64)
    for i, (a, b) in enumerate(pairs):
        at[i, : lengths[i]] = np.concatenate((a[0], b[0]))
        gold[i, : lengths[i]] = np.repeat([a[1], b[1]], [len(a[0]), len(b[0])])
    live = np.arange(2 * window)[None] < lengths[:, None]
    words = list(slots)
    ids, starts = ngram_features(words)
    sizes = np.diff(np.append(starts, len(ids)))
    owner = np.repeat(np.arange(len(words)), sizes)
    known = sorted({w for t in tallies for w in sorted(t, key=lambda w: (-t[w], w))[:lexicon_size]})
    own = np.array([slots[w] for w in known], np.int64)
    weights, extra, move = np.zeros((1 << _BITS, k)), np.zeros((len(known), k)), np.zeros((k, k))
    was = [np.full_like(weights, 1e-3), np.full_like(extra, 1e-3), np.full_like(move, 1e-3)]
    truth = np.zeros((len(words), k))
    np.add.at(truth, (at[live], gold[live]), 1)
    moved = np.zeros((k, k))
    both = live[:, 1:]
    np.add.at(moved, (gold[:, :-1][both], gold[:, 1:][both]), 1)
    for _ in range(rounds):
        emit = np.add.reduceat(weights[ids], starts, axis=0)
        emit[own] += extra
        probs, expected = forward_backward(emit[at], lengths, move, pairs=True)
        flat, where = probs[live], at[live]
        model = np.stack([np.bincount(where, weights=flat[:, j], minlength=len(words)) for j in range(k)], 1)
        gap = truth - model
        by_feature = np.stack([np.bincount(ids, weights=gap[owner, j], minlength=1 << _BITS) for j in range(k)], 1)
        by_feature[0] = 0
        for value, grad, past in zip((weights, extra, move), (by_feature - 0.1 * weights, gap[own] - 0.1 * extra, moved - expected - 0.1 * move), was, strict=True):
            past += grad * grad
            value += 0.3 * grad / np.sqrt(past)
    return Chain(labels, weights.astype(np.float32), {w: extra[i].astype(np.float32) for i, w in enumerate(known)}, move)


def labelled_sample(docs: DataFrame, key: str, text: str, label: str, per_label: int) -> list[tuple[str, str]]:
    """At most ``per_label`` (text, label) pairs of every label, by the least hashes of key and text.

    Labels are counted first; each row is then kept by a hash threshold that leaves about
    twice the rows wanted, equal rows count once, and the least hashes of every label are
    taken on the executors.  More than ``_LABELS`` labels raise ValueError: a field has
    weights for each.
    """
    rows = docs.filter(F.col(text).isNotNull() & F.col(label).isNotNull()).select(F.xxhash64(F.col(key), F.col(text)).alias("hash"), F.col(text).alias("text"), F.col(label).alias("label"))
    counts = written(rows.groupBy("label").count(), "labels")
    if counts.count() > _LABELS:
        raise ValueError(f"{label} has more than {_LABELS} values")
    share = F.pmod("hash", F.lit(1 << 30)) / float(1 << 30)
    near = rows.join(F.broadcast(counts), "label").filter(share * F.col("count") < 2 * per_label + 8).withColumn("at", F.pmod("hash", F.lit(1 << 30)))
    place = F.row_number().over(Window.partitionBy("label").orderBy("at", "hash"))
    chosen = near.dropDuplicates(["label", "hash"]).withColumn("place", place).filter(F.col("place") <= per_label)
    return [(r["text"], r["label"]) for r in sorted(chosen.select("label", "at", "hash", "text").collect(), key=lambda r: (r["label"], r["at"], r["hash"]))]


class Labeller:
    """Labels whole texts; a text longer than a stretch is one chain, whose stretches pass messages to each other."""

    def __init__(self, field: Chain, keep: int, stretch: int, batch_chars: int):
        self.field, self.table, self.known = field, SlotTable(keep), np.zeros((0, len(field.labels)), np.float32)
        self.stretch, self.batch_chars = stretch, batch_chars

    def __call__(self, texts: list[str], unknown: str, with_words: bool = False) -> list[tuple]:
        rows: list[tuple] = []
        for lo, hi in batches(texts, self.batch_chars):
            rows += self._batch(texts[lo:hi], unknown, with_words)
        return rows

    def _batch(self, texts: list[str], unknown: str, with_words: bool) -> list[tuple]:
        field, slots, stretch, k = self.field, self.table.slots, self.stretch, len(self.field.labels)
        marked = [np.fromiter(map(slots.__getitem__, words_in(t)), np.int64) for t in texts]
        if len(slots) > len(self.known):
            self.known = np.concatenate((self.known, field.emissions(list(slots)[len(self.known) :])))
        cuts = [(i, a) for i, m in enumerate(marked) for a in range(0, len(m), stretch)]
        sizes = np.array([min(stretch, len(marked[i]) - a) for i, a in cuts], np.int64)
        owner = np.array([i for i, _ in cuts], np.int64)
        totals = np.zeros((len(texts), k))
        per_word = [np.zeros(len(m), np.int64) for m in marked] if with_words else None

        def scores(some: np.ndarray) -> np.ndarray:
            own = np.zeros((len(some), int(sizes[some].max())), np.int64)
            for j, c in enumerate(some):
                i, a = cuts[c]
                own[j, : sizes[c]] = marked[i][a : a + sizes[c]]
            return self.known[own]

        start, end = np.full((len(cuts), k), 1 / max(k, 1)), np.ones((len(cuts), k))
        for some in self._chains(owner):
            start[some], end[some] = stretch_messages(scores(some), sizes[some], field.transitions, owner[some])
        order = np.argsort(-sizes, kind="stable") if k else np.zeros(0, np.int64)
        for at in range(0, len(order), 2048):
            some = order[at : at + 2048]
            probs = forward_backward(scores(some), sizes[some], field.transitions, ends=(start[some], end[some]))
            np.add.at(totals, owner[some], probs.sum(1, dtype=np.float64))
            if per_word is not None:
                for j, c in enumerate(some):
                    i, a = cuts[c]
                    per_word[i][a : a + sizes[c]] = probs[j, : sizes[c]].argmax(1)
        rows = []
        for i, m in enumerate(marked):
            n = len(m)
            best = int(totals[i].argmax()) if n and k else -1
            row = (field.labels[best], min(1.0, float(totals[i, best]) / n)) if best >= 0 else (unknown, 0.0)
            rows.append(row + ((words_in(texts[i]), [field.labels[x] for x in per_word[i]] if best >= 0 else [unknown] * n) if with_words else ()))
        self.table.trim()
        self.known = self.known[: self.table.keep]
        return rows

    def _chains(self, owner: np.ndarray) -> Iterator[np.ndarray]:
        """Runs of stretches that hold chains of two or more as wholes, about 2048 stretches at once."""
        if not len(self.field.labels):
            return
        held: list[np.ndarray] = []
        for own in np.split(np.arange(len(owner)), np.flatnonzero(np.diff(owner)) + 1):
            if len(own) > 1:
                held.append(own)
                if sum(map(len, held)) >= 2048:
                    yield np.concatenate(held)
                    held = []
        if held:
            yield np.concatenate(held)


_LABELLERS: dict[int, Labeller] = {}


def _labeller(field: Chain, keep: int, stretch: int, batch_chars: int) -> Labeller:
    """The labeller of this worker, which knows the words of earlier batches."""
    if id(field) not in _LABELLERS:
        _LABELLERS.clear()
        _LABELLERS[id(field)] = Labeller(field, keep, stretch, batch_chars)
    return _LABELLERS[id(field)]


def label_texts(docs: DataFrame, key: str, text: str, chain: Chain, *, keep: int = 150_000, stretch: int = 256, batch_chars: int = 4_000_000, with_words: bool = False, unknown: str = "und") -> DataFrame:
    """Rows (key, lang_pred, score) for every row, and with ``with_words`` (words, word_langs).

    Whole texts are labelled, each as one chain; ``stretch`` says how many words are worked
    through at once and changes no result.  Null text and text without a letter give
    ``unknown`` with score 0.
    """
    schema = "key long, lang_pred string, score double" + ", words array<string>, word_langs array<string>" * with_words
    shared = docs.sparkSession.sparkContext.broadcast(chain)  # bounded by the feature buckets and the lexicon size

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        label = _labeller(shared.value, keep, stretch, batch_chars)
        for frame in frames:
            out = pd.DataFrame(label(frame["body"].tolist(), unknown, with_words), columns=["lang_pred", "score", *["words", "word_langs"] * with_words])
            out.insert(0, "key", frame["key"].array)
            yield out

    small = docs.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("body"))
    return small.mapInPandas(run, schema).withColumnRenamed("key", key)


def keep_texts(docs: DataFrame, text: str, chain: Chain, least_score: float, *, keep: int = 150_000, stretch: int = 256, batch_chars: int = 4_000_000, unknown: str = "und") -> DataFrame:
    """The rows of ``docs``, all columns as they are, whose text has a language with at least ``least_score``; one pass, no join."""
    shared = docs.sparkSession.sparkContext.broadcast(chain)
    names = [f"c{i}" for i in range(len(docs.columns))]
    at = docs.columns.index(text)

    def run(parts):
        import pyarrow as pa

        label = _labeller(shared.value, keep, stretch, batch_chars)
        for part in parts:
            got = label([t or "" for t in part.column(at).to_pylist()], unknown)
            yield part.filter(pa.array([lang != unknown and score >= least_score for lang, score in got], pa.bool_()))

    plain = docs.toDF(*names)
    return plain.mapInArrow(run, plain.schema).toDF(*docs.columns)


def held_out(key: Column, divisor: int, remainder: int = 2) -> Column:
    """Whether the checksum of the key's decimal text leaves this remainder; a null key is not held out."""
    return F.coalesce(F.pmod(F.crc32(key.cast("string").cast("binary")), F.lit(divisor)) == remainder, F.lit(False))


def fit(docs: DataFrame, key: str, text: str, label: str, per_label: int = 60) -> Chain:
    return train(labelled_sample(docs, key, text, label, per_label))


def identify_languages(docs: DataFrame, key: str, text: str, label: str, per_label: int = 60, divisor: int = 4) -> DataFrame:
    """Rows (key, held_out, lang_pred, score); the field learns from rows that are not held out only.

    With no labelled row there are no labels and every text is ``und``.
    """
    chain = fit(docs.filter(~held_out(F.col(key), divisor)), key, text, label, per_label)
    return label_texts(docs, key, text, chain).select(key, held_out(F.col(key), divisor).alias("held_out"), "lang_pred", "score")
