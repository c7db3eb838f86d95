"""Best-fit packing by the sum-of-squares rule.

Documents are tokenised and closed with id 0; only those longer than a sequence are cut, the odd piece first. A piece is
placed where the sum, over all gaps, of the squared number of open bins with that gap grows least; a new bin is one of the
choices. Pieces are dealt by their row's number, whatever their ids, to shards of a bounded number of pieces, and each shard is
packed by itself.

Defined cases: null text is empty and still has its closing id; a piece as long as a sequence has a sequence of its own;
an empty table gives an empty table; repeated rows are packed one by one (they give equal rows up to their place).
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathtable.llm.common import durable
from pathtable.llm.tokens import Encoder, vocabulary

#: Tokens of a sequence, and pieces of a shard on average.
CAPACITY, SHARD = 2048, 25_000
PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, id_col: str = "doc_id", text: str = "text", path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """A row a piece, with the digest of its ids."""
    path = vocabulary(path)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc = Encoder.of(path)
        for b in batches:
            for lo in range(0, len(b), 500):
                part = b.iloc[lo : lo + 500]
                rows = []
                for i, ids in zip(part["doc_id"], enc.encode([t if isinstance(t, str) else "" for t in part["text"]]), strict=True):
                    ids += b"\0\0\0\0"
                    n = len(ids) // 4
                    edge = n % capacity or capacity
                    for p, s in enumerate([0, *range(edge, n, capacity)]):
                        e = edge if p == 0 else s + capacity
                        rows.append((i, p, s, e - s, zlib.crc32(ids[4 * s : 4 * e])))
                yield pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.selectExpr(f"cast(`{id_col}` as bigint) as doc_id", f"`{text}` as text").mapInPandas(run, PIECE)


def place(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each piece, in the order given."""
    count = np.zeros(capacity + 1, np.int64)  # open bins by gap; full bins don't count
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    bins, offsets, made = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), 0
    for i, s in enumerate(lengths.tolist()):
        best = None
        if s < capacity:
            # filling a bin of gap g turns N(g) into N(g) - 1 and N(g - s) into N(g - s) + 1
            gain = count[: capacity + 1 - s] - count[s:]
            gain[0] = -count[s] - 1 if count[s] else 0  # a bin filled up leaves the sum
            open_ = count[s:] > 0
            if open_.any():
                g = int(np.argmin(np.where(open_, gain, capacity * len(lengths) + 1)))
                # growth is 2 * gain + 2, that of a new bin 2 * N(capacity - s) + 1
                if 2 * int(gain[g]) + 2 <= 2 * int(count[capacity - s]) + 1:
                    best = g + s
        if best is None:
            b, gap, made = made, capacity, made + 1
        else:
            b, gap = stacks[best].pop(), best
            count[best] -= 1
        bins[i], offsets[i] = b, capacity - gap
        if gap > s:
            stacks[gap - s].append(b)
            count[gap - s] += 1
    return bins, offsets


def packed(rows: DataFrame, capacity: int = CAPACITY, shard: int = SHARD) -> DataFrame:
    """rows (as pieces() gives them, materialised, so that a row's number stays) with sequence_id and offset."""
    n = rows.count()
    shards = max(1, -(-n // shard))

    def run(key, g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable", ignore_index=True)
        bins, offsets = place(g["length"].to_numpy(), capacity)
        g["sequence_id"] = (int(key[0]) << 32) + bins
        g["offset"] = offsets
        return g.drop(columns="shard")

    key = F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(shards)).cast("int")
    return rows.withColumn("shard", key).repartition(shards, "shard").groupBy("shard").applyInPandas(run, PIECE + ", sequence_id long, offset long")


def packing_report(docs: DataFrame, path: str | None = None) -> DataFrame:
    return packed(durable(pieces(docs, path=path)))
