"""Best-fit packing into bins of several permitted lengths.

Documents are dealt to shards of bounded size and each shard packs by itself, largest pieces
first: a piece goes to the open bin that it leaves least room in; if none has room, the
permitted length of least cost is opened for it. Cost is what a bin of that length wastes
on the pieces still to come that would fill it, plus a fixed charge per bin. At the end
every bin shrinks to the smallest permitted length that holds its contents.

Documents longer than the greatest length are split into pieces of that length and a rest.

Defined results: null and empty texts have no words and one piece of length 0 in no bin;
rows that repeat an id are packed each and dealt over shards like any others; ties go by id; extra columns are ignored; an empty
table gives an empty result.
"""

from __future__ import annotations

import functools
from bisect import bisect_left, insort

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.llm.common import cut, word_count

CAPACITIES = (256, 512, 1024, 2048, 4096)
SCHEMA = "doc_id long, piece long, word_from long, length long, bin string, bin_length long, offset long"


def opening(size: int, rest: np.ndarray, capacities: tuple[int, ...], charge: float) -> int:
    """The length to open for a piece: cost per word held, filling up greedily from the pieces to come."""
    best, best_cost = 0, np.inf
    for c in capacities:
        if c < size:
            continue
        room, i = c - size, 0
        while room > 0:  # the largest piece left that fits, from where the last one stood
            i = max(i, int(np.searchsorted(-rest, -room, side="left")))
            if i >= len(rest):
                break
            room -= int(rest[i])
            i += 1
        cost = (charge + c) / (c - room)
        if cost < best_cost - 1e-12:
            best, best_cost = c, cost
    return best


def pack(sizes: list[int], capacities: tuple[int, ...], charge: float) -> tuple[list[int], list[int], list[int]]:
    """Bin, offset of every piece, and bin lengths; pieces come sorted, largest first."""
    bins, offsets, filled, length = [], [], [], []
    open_room: list[tuple[int, int]] = []
    rest = np.array(sizes, np.int64)
    for at, size in enumerate(sizes):
        i = bisect_left(open_room, (size, -1))
        if i < len(open_room):
            room, b = open_room.pop(i)
        else:
            b, room = len(filled), opening(size, rest[at + 1 :], capacities, charge)
            filled.append(0), length.append(room)
        bins.append(b), offsets.append(filled[b])
        filled[b] += size
        if room > size:
            insort(open_room, (room - size, b))
    return bins, offsets, [min(c for c in capacities if c >= f) for f in filled]


def _shard(frame: pd.DataFrame, capacities: tuple[int, ...], charge: float) -> pd.DataFrame:
    top, pieces = capacities[-1], []
    for doc, size in zip(frame["id"].tolist(), frame["size"].tolist(), strict=True):
        doc = None if pd.isna(doc) else int(doc)
        for k, start in enumerate(range(0, max(1, size), top)):
            pieces.append((-min(top, size - start), doc is None, doc or 0, k, start))
    pieces.sort()
    full = [p for p in pieces if p[0] < 0]
    bins, offsets, lengths = pack([-p[0] for p in full], capacities, charge)
    shard = int(frame["shard"].iloc[0])
    rows = [(None if no_id else doc, k, start, -size, f"{shard}-{b}", lengths[b], o) for (size, no_id, doc, k, start), b, o in zip(full, bins, offsets, strict=True)]
    rows += [(None if no_id else doc, k, start, 0, None, 0, 0) for _, no_id, doc, k, start in pieces[len(full) :]]
    out = pd.DataFrame(rows, columns=[x.split()[0] for x in SCHEMA.split(", ")])
    return out.astype({c: "Int64" for c in ("doc_id", "piece", "word_from", "length", "bin_length", "offset")})


def pack_documents(docs: DataFrame, capacities: tuple[int, ...] = CAPACITIES, charge: float = 8.0, shard_docs: int = 512, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """A row per piece: doc_id, piece, word_from, length, bin, bin_length, offset."""
    sized = cut(docs.select(F.col(doc_id).cast("long").alias("id"), word_count(F.col(text)).alias("size")), "sizes")
    shards = max(1, -(-sized.count() // shard_docs))
    # the row's place in the written table deals rows of equal id and size apart, so no shard is hot
    dealt = sized.withColumn("shard", F.pmod(F.xxhash64("id", "size", F.monotonically_increasing_id()), F.lit(shards)).cast("int"))
    return dealt.groupBy("shard").applyInPandas(functools.partial(_shard, capacities=tuple(sorted(capacities)), charge=charge), SCHEMA)
