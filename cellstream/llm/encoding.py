"""Byte-level BPE encoding and decoding of whole texts by the rank queue of ``bpe``."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import SlotTable, rank_codec

_PIECES: dict[str, tuple[SlotTable, list, list, list]] = {}


def batches(texts: list[str], chars: int, each: int = 0) -> Iterator[tuple[int, int]]:
    """Cuts a list of texts into runs of about ``chars`` characters, where every text counts ``each`` more; a longer text is a run of its own."""
    begin = held = 0
    for k, text in enumerate(texts):
        cost = len(text) + each
        if held and held + cost > chars:
            yield begin, k
            begin, held = k, 0
        held += cost
    if begin < len(texts):
        yield begin, len(texts)


def encode_column(df: DataFrame, key: str, text: str, rank_file: str, pattern: str, *, with_ids: bool = False, batch_chars: int = 8_000_000, keep: int = 150_000) -> DataFrame:
    """One row for each row of ``df``: key, n_tokens, ids_sha256, decoded_sha256 (and ``ids`` if asked for).

    Every match of ``pattern`` is encoded by itself, without special tokens.  Distinct
    pre-tokens of a batch are encoded together, once; the first ``keep`` of a worker are
    kept for its later batches.  Null text counts as empty: no ids, digests of nothing.
    Repeated rows give repeated results; other columns are left out.
    """
    schema = "key long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import regex

        codec, find = rank_codec(rank_file), regex.compile(pattern).findall
        if rank_file not in _PIECES:
            _PIECES[rank_file] = SlotTable(keep), [], [], []
        table, ids, written, decoded = _PIECES[rank_file]
        slots = table.slots
        for frame in frames:
            texts = frame["body"].tolist()
            rows = []
            for lo, hi in batches(texts, batch_chars):
                marked = [list(map(slots.__getitem__, find(t))) for t in texts[lo:hi]]
                new = list(slots)[len(ids) :] if len(slots) > len(ids) else []
                for got in codec.encode([p.encode() for p in new]):
                    ids.append(got)
                    written.append(" ".join(map(str, got)))
                    decoded.append(b"".join(map(codec.bytes_of.__getitem__, got)))
                for m in marked:
                    said = " ".join(map(written.__getitem__, m))
                    row = (said.count(" ") + 1 if m else 0, hashlib.sha256(said.encode()).hexdigest(), hashlib.sha256(b"".join(map(decoded.__getitem__, m))).hexdigest())
                    rows.append(row + ([i for s in m for i in ids[s]],) if with_ids else row)
                table.trim()
                for kept in (ids, written, decoded):
                    del kept[table.keep :]
            out = pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids])
            out.insert(0, "key", frame["key"].array)
            yield out

    small = df.select(F.col(key).cast("long").alias("key"), F.coalesce(F.col(text), F.lit("")).alias("body"))
    return small.mapInPandas(run, schema).withColumnRenamed("key", key)


def decode_ids(df: DataFrame, key: str, ids: str, rank_file: str) -> DataFrame:
    """Bytes of every list of ids: (key, decoded binary).  Null ids give null; an unknown id raises KeyError."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table = rank_codec(rank_file).bytes_of
        for frame in frames:
            frame["decoded"] = [None if x is None else b"".join(map(table.__getitem__, map(int, x))) for x in frame.pop("ids")]
            yield frame

    return df.select(F.col(key).cast("long").alias("key"), F.col(ids).alias("ids")).mapInPandas(run, "key long, decoded binary").withColumnRenamed("key", key)
