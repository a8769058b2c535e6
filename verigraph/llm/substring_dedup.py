"""Removal of repeated word passages by difference-cover anchors.

A window of `window` words that also starts in a document with a smaller id is a repeat, and
every word it covers goes. With period v and a difference cover D of it, any two equal
windows hold an anchor, a run of window - v + 1 words at a position in D modulo v in both
documents: so only those positions are hashed and sent. Anchors found in two different texts
are then extended to the windows around them, and only these are compared by hash.

Anchors and windows travel in packed rows, one per batch and hash bucket, so the shuffle
costs little more than the bits of the hashes; buckets and document groups grow with the
input and stay of bounded size each. A window that many documents of one group hold
is sent for the smallest id only, once this group knows the rest to be repeats. Windows go by
64-bit hashes of their words; two different ones are taken for equal with probability 5e-20.

Defined results: a null text has no words; texts equal word by word are repeats as a whole
(from `window` words on); rows that repeat an id are judged as one document of that id and
never against each other; rows with a null id are kept as they are; extra columns pass
through; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.llm.common import Windows, cut, even_parts, free_name, release, utf8_words, words_column

#: Perfect difference covers; every residue of the period is a difference of two members.
COVERS = {3: (0, 1), 7: (0, 1, 3), 13: (0, 1, 3, 9)}
LOW = np.uint64((1 << 40) - 1)
#: Tasks that share the copies of one text.
SALTS = 16


def cover_positions(n: int, period: int) -> np.ndarray:
    """The word positions below n that lie in the cover."""
    at = np.arange(-(-n // period) * period).reshape(-1, period)[:, COVERS[period]].ravel()
    return at[at < n]


def _five(keys: np.ndarray) -> bytes:
    return np.ascontiguousarray(keys).view(np.uint8).reshape(-1, 8)[:, :5].tobytes()


def _from_five(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(raw, np.uint8).reshape(-1, 5)
    return out.view(np.uint64).ravel()


def _group_of(doc: int, groups: int) -> int:
    return zlib.crc32(str(doc).encode()) % groups


def _flat(docs: list[int], parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    sizes = [len(p) for p in parts]
    return np.repeat(np.array(docs, np.int64), sizes), np.concatenate(parts) if parts else np.zeros(0, np.uint64)


def _by_bucket(keys: np.ndarray, buckets: int):
    """(bucket, positions) of each bucket, by the bits above the low forty."""
    b = ((keys >> np.uint64(40)) % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(b, kind="stable")
    at = np.flatnonzero(np.diff(b[order], prepend=-1))
    for i in np.split(order, at[1:]) if len(at) else ():
        yield int(b[i[0]]), i


def _anchors(batches: Iterator[pa.RecordBatch], buckets: int, anchor: int, period: int) -> Iterator[pa.RecordBatch]:
    """Rows (bucket, keys, docs, texts): packed anchors with the document and a hash of its whole text."""
    import xxhash

    for batch in batches:
        docs, texts, parts, seen = [], [], [], set()
        for doc, text in sorted((d, t) for d, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) if d is not None and t):
            joined = utf8_words(text)
            whole = xxhash.xxh3_64_intdigest(joined)
            if whole in seen:  # a copy: removed as a whole anyway
                continue
            seen.add(whole)
            w = Windows(joined)
            if w.n >= anchor + period - 1:
                docs.append(doc), texts.append(whole)
                parts.append(np.unique(w.hashes(anchor, cover_positions(w.n - anchor + 1, period))))
        if not docs:
            continue
        doc_of, keys = _flat(docs, parts)
        text_of = np.repeat(np.array(texts, np.uint64), [len(p) for p in parts])
        rows = [(b, _five(keys[i]), doc_of[i].tobytes(), text_of[i].tobytes()) for b, i in _by_bucket(keys, buckets)]
        yield pa.RecordBatch.from_arrays(
            [pa.array([r[0] for r in rows], pa.int32()), *[pa.array([r[j] for r in rows], pa.binary()) for j in (1, 2, 3)]], names=["bucket", "keys", "docs", "texts"]
        )


REPLY = "grp int, docs binary, keys binary"


def _reply(docs: np.ndarray, keys: np.ndarray, groups: int) -> pd.DataFrame:
    """Packed (document, key) rows, one per document group."""
    ids, back = np.unique(docs, return_inverse=True)
    grp = np.array([_group_of(d, groups) for d in ids.tolist()], np.int64)[back] if len(ids) else np.zeros(0, np.int64)
    order = np.argsort(grp, kind="stable")
    at = np.flatnonzero(np.diff(grp[order], prepend=-1))
    spans = np.split(order, at[1:]) if len(at) else []
    return pd.DataFrame({"grp": [int(grp[s[0]]) for s in spans], "docs": [docs[s].tobytes() for s in spans], "keys": [keys[s].tobytes() for s in spans]}, columns=["grp", "docs", "keys"])


def _runs(sorted_keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts of the runs of equal keys, and the run of each position."""
    new = np.diff(sorted_keys, prepend=sorted_keys[:1] ^ np.uint64(1)) != 0
    return np.flatnonzero(new), np.cumsum(new) - 1


def _shared(frame: pd.DataFrame, groups: int) -> pd.DataFrame:
    """Of one bucket: the anchors that two different texts hold, told to their documents."""
    keys = np.concatenate([_from_five(x) for x in frame["keys"]])
    docs = np.concatenate([np.frombuffer(x, np.int64) for x in frame["docs"]])
    texts = np.concatenate([np.frombuffer(x, np.uint64) for x in frame["texts"]])
    order = np.argsort(keys, kind="stable")
    keys, docs, texts = keys[order], docs[order], texts[order]
    at, run = _runs(keys)
    hit = (np.minimum.reduceat(texts, at) != np.maximum.reduceat(texts, at))[run]
    return _reply(docs[hit], keys[hit] | (np.uint64(frame["bucket"].iloc[0]) << np.uint64(40)), groups)


def _extend(key, texts: pd.DataFrame, found: pd.DataFrame, buckets: int, groups: int, window: int, period: int, anchor_buckets: int) -> pd.DataFrame:
    """Of one document group: candidate windows around shared anchors.

    ask rows go to the bucket of a window's hash with its smallest document here; own rows
    are documents with windows already known to repeat in this group.
    """
    anchor = window - period + 1
    copies = set(np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(d, np.int64) for d, k in zip(found["docs"], found["keys"], strict=True) if k is None]]).tolist())
    docs = np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(d, np.int64) for d, k in zip(found["docs"], found["keys"], strict=True) if k is not None]])
    keys = np.concatenate([np.zeros(0, np.uint64), *[np.frombuffer(k, np.uint64) for k in found["keys"] if k is not None]])
    order = np.argsort(docs, kind="stable")
    docs, keys = docs[order], keys[order]
    mine, parts, out = [], [], []
    for doc, text in sorted(zip(texts["id"].tolist(), texts["text"].tolist(), strict=True)):
        lo, hi = np.searchsorted(docs, [doc, doc + 1])
        if lo == hi or doc in copies:
            continue
        w = Windows(utf8_words(text))
        if w.n < window:
            continue
        at = cover_positions(w.n - anchor + 1, period)
        h = w.hashes(anchor, at)
        h = (h & LOW) | ((h >> np.uint64(40)) % np.uint64(anchor_buckets) << np.uint64(40))
        at = at[np.isin(h, keys[lo:hi])]
        starts = np.unique((at[:, None] - np.arange(period)).ravel())
        starts = starts[(starts >= 0) & (starts <= w.n - window)]
        if len(starts):
            mine.append(doc), parts.append(np.unique(w.hashes(window, starts)))
    if mine:
        doc_of, hashes = _flat(mine, parts)
        order = np.lexsort((doc_of, hashes))
        doc_of, hashes = doc_of[order], hashes[order]
        at, run = _runs(hashes)
        known = doc_of > doc_of[at][run]
        if known.any():
            r = _reply(doc_of[known], hashes[known], groups)
            out += [("own", int(g), d, k) for g, d, k in zip(r["grp"], r["docs"], r["keys"], strict=True)]
        ask_doc, ask_key = doc_of[at], hashes[at]
        out += [("ask", b, ask_doc[i].tobytes(), ask_key[i].tobytes()) for b, i in _by_bucket(ask_key, buckets)]
    return pd.DataFrame(out, columns=["kind", "grp", "docs", "keys"])


def _repeats(frame: pd.DataFrame, groups: int) -> pd.DataFrame:
    """Of one bucket of windows: those that a smaller document holds, told to their documents."""
    keys = np.concatenate([np.frombuffer(x, np.uint64) for x in frame["keys"]])
    docs = np.concatenate([np.frombuffer(x, np.int64) for x in frame["docs"]])
    order = np.lexsort((docs, keys))
    keys, docs = keys[order], docs[order]
    at, run = _runs(keys)
    hit = docs > docs[at][run]
    return _reply(docs[hit], keys[hit], groups)


def _drop(key, texts: pd.DataFrame, told: pd.DataFrame, window: int) -> pd.DataFrame:
    """Of one document group: what is left of the documents with repeats."""
    docs = np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(d, np.int64) for d in told["docs"]]])
    keys = np.concatenate([np.zeros(0, np.uint64), *[np.frombuffer(k, np.uint64) for k in told["keys"]]])
    order = np.argsort(docs, kind="stable")
    docs, keys = docs[order], keys[order]
    out = []
    for doc, text in zip(texts["id"].tolist(), texts["text"].tolist(), strict=True):
        lo, hi = np.searchsorted(docs, [doc, doc + 1])
        if lo == hi:
            continue
        joined = utf8_words(text)
        w = Windows(joined)
        if w.n < window:
            continue
        hit = np.flatnonzero(np.isin(w.hashes(window), keys[lo:hi]))
        if len(hit):
            edge = np.zeros(w.n + 1, np.int64)
            np.add.at(edge, hit, 1)
            np.add.at(edge, hit + window, -1)
            gone = np.cumsum(edge[:-1]) > 0
            left = b" ".join(x for x, g in zip(joined.split(b" "), gone.tolist(), strict=True) if not g)
            out.append((doc, zlib.crc32(joined), len(joined), int(gone.sum()), left.decode("utf-8", "surrogatepass")))
    return pd.DataFrame(out, columns=["id", "crc", "len", "n_removed", "left"])


def repeated_passages(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = 13, period: int = 7) -> DataFrame:
    """docs with its text column as it is left, and n_words, n_removed.

    Texts that lose nothing stay as they were; others are their remaining words joined by one
    space.
    """
    base = docs.select(F.col(doc_id).cast("long").alias("id"), F.col(text).alias("text"))
    joined = words_column(F.col("text"))
    measured = base.select(
        "id", F.sha2(joined, 256).alias("h"), F.crc32(joined.cast("binary")).alias("crc"), F.octet_length(joined).alias("len"),
        F.when(joined == "", 0).otherwise(F.octet_length(joined) - F.octet_length(F.replace(joined, F.lit(" "), F.lit(""))) + 1).cast("long").alias("n_words"),
    )
    measured = cut(measured, "measured")
    volume = measured.agg(F.sum("len")).first()[0] or 0
    buckets, groups = even_parts(volume, 8 << 20, 96), even_parts(volume, 4 << 20, 256)

    # whole copies: of texts with enough words all but the smallest id; salted, as one text may be a third of all
    long_ones = measured.filter(f"n_words >= {window} and id is not null")
    first = long_ones.groupBy("h").agg(F.min("id").alias("first"), F.max("id").alias("last")).filter("first < last").select("h", "first")
    first = first.select("h", "first", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    copies = cut(long_ones.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).join(first, ["h", "salt"]).filter("id > first").select("id", "h"), "copies")
    group = F.pmod(F.crc32(F.col("id").cast("string").cast("binary")), F.lit(groups)).cast("int")

    anchor = window - period + 1
    sent = base.mapInArrow(lambda it: _anchors(it, buckets, anchor, period), "bucket int, keys binary, docs binary, texts binary")
    shared = cut(sent.groupBy("bucket").applyInPandas(lambda f: _shared(f, groups), REPLY), "shared")
    raw = F.expr("unhex(lpad(hex(id), 16, '0'))")
    as_copy = copies.select(group.alias("grp"), F.reverse(F.transform(F.sequence(F.lit(1), F.lit(8)), lambda i: F.substring(raw, i, 1))).alias("b"))
    as_copy = as_copy.select("grp", F.expr("concat(b[0], b[1], b[2], b[3], b[4], b[5], b[6], b[7])").alias("docs"), F.lit(None).cast("binary").alias("keys"))
    texts = base.filter("id is not null and text is not null").select(group.alias("grp"), "id", "text")
    kinds = "kind string, grp int, docs binary, keys binary"
    extended = texts.groupBy("grp").cogroup(shared.unionByName(as_copy).groupBy("grp")).applyInPandas(
        lambda k, a, b: _extend(k, a, b, buckets, groups, window, period, buckets), kinds
    )
    extended = cut(extended, "windows")
    release(shared)
    asked = extended.filter("kind = 'ask'").select("grp", "docs", "keys")
    told = asked.groupBy("grp").applyInPandas(lambda f: _repeats(f, groups), REPLY)
    told = told.unionByName(extended.filter("kind = 'own'").select("grp", "docs", "keys"))
    # texts come from the table again: carried along, they would be stored and shuffled beside these files
    changed = texts.groupBy("grp").cogroup(told.groupBy("grp")).applyInPandas(
        lambda k, a, b: _drop(k, a, b, window), "id long, crc long, len int, n_removed long, left string"
    )
    changed = cut(changed.dropDuplicates(["id", "crc", "len"]), "changed")
    release(extended)
    gone = copies.distinct().withColumnRenamed("id", "c_id").withColumnRenamed("h", "c_h")
    fate = measured.join(changed, ["id", "crc", "len"], "left").join(gone, (F.col("id") == F.col("c_id")) & (F.col("h") == F.col("c_h")), "left")
    fate = fate.select(
        "id", "h", "n_words",
        F.when(F.col("c_id").isNotNull(), F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(F.col("c_id").isNotNull(), F.lit("")).otherwise(F.col("left")).alias("left"),
    )
    return fate


def substring_dedup(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = 13, period: int = 7) -> DataFrame:
    """docs without the words of repeated windows, with the columns it has, whatever their names."""
    fate = repeated_passages(docs, doc_id, text, window, period).filter("n_removed > 0").dropDuplicates(["id", "h"])
    id_, h, left = (free_name(docs, x) for x in ("id", "h", "left"))
    fate = fate.select(F.col("id").alias(id_), F.col("h").alias(h), F.col("left").alias(left))
    hit = (F.col(f"`{doc_id}`").cast("long") == F.col(id_)) & (F.sha2(words_column(F.col(f"`{text}`")), 256) == F.col(h))
    return docs.join(fate, hit, "left").withColumn(text, F.coalesce(left, f"`{text}`")).select(*[f"`{c}`" for c in docs.columns])


def digest(docs: DataFrame, window: int = 13) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 per row of docs."""
    fate = repeated_passages(docs, window=window)
    return fate.select(F.col("id").alias("doc_id"), "n_words", "n_removed", F.when(F.col("n_removed") > 0, F.sha2(F.coalesce("left", F.lit("")), 256)).otherwise(F.col("h")).alias("kept_sha256"))


#: The same result with every window in one table.
ORACLE = r"""
WITH w AS (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
g AS (SELECT doc_id, unnest(generate_series(1, len(w) - 12)) AS i, w FROM w WHERE len(w) >= 13),
h AS (SELECT doc_id, i, md5(array_to_string(w[i:i+12], ' ')) AS h FROM g),
m AS (SELECT h, min(doc_id) AS first FROM h GROUP BY h),
c AS (SELECT DISTINCT h.doc_id, h.i + k.k AS p FROM h JOIN m ON h.h = m.h AND m.first < h.doc_id, (SELECT unnest(generate_series(0, 12)) AS k) k),
p AS (SELECT doc_id, unnest(generate_series(1, len(w))) AS p, unnest(w) AS word FROM w WHERE len(w) > 0),
k AS (SELECT p.doc_id, count(c.p) AS gone, string_agg(p.word, ' ' ORDER BY p.p) FILTER (WHERE c.p IS NULL) AS kept FROM p LEFT JOIN c ON c.doc_id = p.doc_id AND c.p = p.p GROUP BY p.doc_id)
SELECT w.doc_id, CAST(len(w.w) AS BIGINT) AS n_words, coalesce(k.gone, 0) AS n_removed, sha256(coalesce(k.kept, '')) AS kept_sha256 FROM w LEFT JOIN k ON k.doc_id = w.doc_id"""
