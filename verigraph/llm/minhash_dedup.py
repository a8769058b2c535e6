"""Near-duplicate documents by b-bit MinHash.

One pass makes, per text, the set of word shingles, its minima under many multiplications,
the low b bits of each minimum packed into longs, and band keys from the full minima. Texts
with equal sets form one class. Classes are compared by collision-corrected estimates, bit
counts of packed signatures, where they share a band bucket: first with their bucket's
smallest member, then those unlike it with the others of that group. Estimates that may
reach the threshold make clusters, so sharing buckets by chance ties nothing together.
Clusters are compared in tiles of bounded size and confirmed on the full sets. A tile
returns a spanning forest of its links, so rows follow members and never pairs.

With 24 bands of 4 minima a pair at similarity 0.85 is missed with probability 2e-8.

Defined results: null texts and texts without words have an empty set, are linked with
nothing and kept; equal texts are one class whatever their ids; rows that repeat an id are
each returned and share the component of their id; a null id is never linked; extra columns
are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.llm.common import Windows, components, cut, even_parts, mix64, release, utf8_words

BANDS, ROWS, BITS = 24, 4, 4
HASHES = BANDS * ROWS
LANES = 64 // BITS
_rng = np.random.default_rng(97)
_TIMES = _rng.integers(1, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLUS = _rng.integers(0, 1 << 63, HASHES, dtype=np.uint64)
_FOLD = _rng.integers(1, 1 << 63, ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BAND = mix64(np.arange(1, BANDS + 1, dtype=np.uint64))

PRINTS = "id long, n_shingles long, s1 long, s2 long, sig array<long>, bands array<long>"


def minima(shingles: np.ndarray) -> np.ndarray:
    """The least value of each of the multiplicative hash functions over a set."""
    step = max(1, (1 << 19) // max(1, len(shingles)))
    parts = [
        (_TIMES[i : i + step, None] * shingles[None, :] + _PLUS[i : i + step, None]).min(axis=1) for i in range(0, HASHES, step)
    ]
    return np.concatenate(parts)


def packed(low: np.ndarray) -> np.ndarray:
    """The low BITS bits of each minimum, LANES of them in a long."""
    bits = (mix64(low) & np.uint64((1 << BITS) - 1)).reshape(-1, LANES)
    return np.bitwise_or.reduce(bits << (np.arange(LANES, dtype=np.uint64) * np.uint64(BITS)), axis=1)


def band_keys(low: np.ndarray) -> np.ndarray:
    return mix64((low.reshape(BANDS, ROWS) * _FOLD).sum(axis=1, dtype=np.uint64) ^ _BAND)


def _prints(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    import xxhash

    for batch in batches:
        n, s1, s2, sig, bands = [], [], [], [], []
        for text in batch.column(1).to_pylist():
            u = Windows(utf8_words(text, lower=True)).shingles(k)
            n.append(len(u))
            if len(u):
                digest = np.frombuffer(xxhash.xxh3_128_digest(u.tobytes()), np.int64)
                low = minima(u)
                s1.append(int(digest[0])), s2.append(int(digest[1]))
                sig.append(packed(low).view(np.int64)), bands.append(band_keys(low).view(np.int64))
            else:
                s1.append(None), s2.append(None), sig.append(None), bands.append(None)
        longs = pa.list_(pa.int64())
        yield pa.RecordBatch.from_arrays(
            [batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(s1, pa.int64()), pa.array(s2, pa.int64()), pa.array(sig, longs), pa.array(bands, longs)],
            names=["id", "n_shingles", "s1", "s2", "sig", "bands"],
        )


def estimates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Similarities of all rows of a to all of b from packed signatures: share of equal lanes,
    corrected for the ones that agree by chance."""
    equal = np.full((len(a), len(b)), HASHES, np.int32)
    ones = np.uint64(sum(1 << (i * BITS) for i in range(LANES)))
    for k in range(a.shape[1]):
        x = a[:, k, None] ^ b[None, :, k]
        any_bit = x.copy()
        for i in range(1, BITS):
            any_bit |= x >> np.uint64(i)
        equal -= np.bitwise_count(any_bit & ones)
    chance = 1.0 / (1 << BITS)
    return (equal / HASHES - chance) / (1.0 - chance)


def row_estimates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Similarities of the rows of a to the same rows of b, as in estimates."""
    x = a ^ b
    any_bit = x.copy()
    for i in range(1, BITS):
        any_bit |= x >> np.uint64(i)
    equal = HASHES - np.bitwise_count(any_bit & np.uint64(sum(1 << (i * BITS) for i in range(LANES)))).sum(axis=1, dtype=np.int32)
    chance = 1.0 / (1 << BITS)
    return (equal / HASHES - chance) / (1.0 - chance)


def forest_of(n: int, i: np.ndarray, j: np.ndarray) -> list[int]:
    """Places of the pairs (i, j) of 0..n-1 that make a spanning forest of them."""
    parent, taken = list(range(n)), []

    def top(x: int) -> int:
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    for at, (a, b) in enumerate(zip(i.tolist(), j.tolist(), strict=True)):
        ta, tb = top(a), top(b)
        if ta != tb:
            parent[ta] = tb
            taken.append(at)
    return taken


def _to_pivots(frame: pd.DataFrame, least: float) -> pd.DataFrame:
    """Whether each member may be linked with its pivot; every job holds the pivots of its members."""
    sig = np.stack(frame["sig"].to_numpy()).view(np.uint64)
    own = np.flatnonzero((frame["id"] == frame["pivot"]).to_numpy())
    at = own[pd.Index(frame["pivot"].to_numpy()[own]).get_indexer(frame["pivot"].to_numpy())]
    out = frame[["pivot", "id"]].assign(near=row_estimates(sig, sig[at]) >= least)
    return out[(frame["id"] != frame["pivot"]).to_numpy()]


def _to_others(frame: pd.DataFrame, least: float) -> pd.DataFrame:
    """A spanning forest of the pairs of far members (side 0) and others (side 1) that may be linked."""
    out = []
    for _, part in frame.groupby(["pivot", "i", "j"], sort=True):
        ids, side = part["id"].to_numpy(), part["side"].to_numpy()
        sig = np.stack(part["sig"].to_numpy()).view(np.uint64)
        rows, cols = np.flatnonzero(side == 0), np.flatnonzero(side)
        i, j = np.nonzero(estimates(sig[rows], sig[cols]) >= least)
        names, code = np.unique(ids, return_inverse=True)  # a far member is one of the others, too
        a, b = code[rows[i]], code[cols[j]]
        out += [(int(names[a[x]]), int(names[b[x]])) for x in forest_of(len(names), a, b)]
    return pd.DataFrame(out, columns=["a", "b"]).astype("int64")


def candidate_clusters(reps: DataFrame, least: float, tile: int) -> DataFrame:
    """(node, comp) of rows of reps (id, sig, bands) that share a bucket with one whose estimate reaches least, directly or through others."""
    members = reps.select("id", F.explode("bands").alias("key"))
    buckets = members.groupBy("key").agg(F.min("id").alias("pivot"), F.count("*").alias("n")).filter("n > 1").select("key", "pivot")
    stars = cut(members.join(buckets, "key").filter("id <> pivot").select("pivot", "id").distinct(), "stars")
    shape = stars.groupBy("pivot").agg(F.count("*").alias("n")).withColumn("tiles", F.ceil(F.col("n") / F.lit(tile)).cast("int"))
    jobs = even_parts(stars.count(), 4096, 64)
    sig = reps.select("id", "sig")
    # a member meets its pivot in one of the tiles of the group; the pivot goes to all of them
    dealt = stars.join(shape.select("pivot", "tiles"), "pivot").select("pivot", "id", "tiles", F.pmod(F.xxhash64("id"), F.col("tiles")).cast("int").alias("t"))
    heads = shape.select("pivot", F.col("pivot").alias("id"), "tiles", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("t"))
    job = F.when(F.col("tiles") == 1, F.concat(F.lit("s"), F.pmod(F.xxhash64("pivot"), F.lit(jobs)))).otherwise(F.concat_ws("-", "pivot", "t"))
    seen = dealt.unionByName(heads).withColumn("job", job).join(sig, "id").select("job", "pivot", "id", "sig")
    judged = cut(seen.groupBy("job").applyInPandas(functools.partial(_to_pivots, least=least), "pivot long, id long, near boolean"), "judged")
    # members unlike their pivot may be like others of its group
    far = judged.filter("not near").groupBy("pivot").agg(F.count("*").alias("m")).join(shape, "pivot").filter("n > 1")
    far = cut(far.select("pivot", "tiles", F.ceil(F.col("m") / F.lit(tile)).cast("int").alias("far_tiles")), "far")
    rest = judged.join(far, "pivot")
    place = lambda c: F.pmod(F.xxhash64("id"), F.col(c)).cast("int")
    spread = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    left = rest.filter("not near").select("pivot", "id", "tiles", "far_tiles", place("far_tiles").alias("i"), spread("tiles").alias("j"), F.lit(0).alias("side"))
    right = rest.select("pivot", "id", "tiles", "far_tiles", spread("far_tiles").alias("i"), place("tiles").alias("j"), F.lit(1).alias("side"))
    whole = (F.col("tiles") == 1) & (F.col("far_tiles") == 1)
    job = F.when(whole, F.concat(F.lit("s"), F.pmod(F.xxhash64("pivot"), F.lit(jobs)))).otherwise(F.concat_ws("-", "pivot", "i", "j"))
    both = left.unionByName(right).withColumn("job", job).join(sig, "id").select("job", "pivot", "i", "j", "id", "side", "sig")
    pairs = both.groupBy("job").applyInPandas(functools.partial(_to_others, least=least), "a long, b long")
    out = components(cut(judged.filter("near").select(F.col("pivot").alias("a"), F.col("id").alias("b")).unionByName(pairs), "maybe"))
    release(stars, judged, far)
    return out


def _squeeze(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import zstandard

    z = zstandard.ZstdCompressor(level=3)
    for batch in batches:
        small = [z.compress(utf8_words(t, lower=True)) for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(small, pa.binary())], names=["id", "z"])


def intersections(sets: list[np.ndarray], rows: np.ndarray, cols: np.ndarray) -> np.ndarray:
    """Sizes of all intersections, as products of incidence matrices over the values that two sets share."""
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    values, code, often = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = often[code] > 1
    owner, code = owner[shared], (np.cumsum(often > 1) - 1)[code[shared]]
    order = np.argsort(code, kind="stable")
    owner, code = owner[order], code[order]
    out, width = np.zeros((len(rows), len(cols)), np.float32), 4096
    for start in range(0, int(code[-1]) + 1 if len(code) else 0, width):
        lo, hi = np.searchsorted(code, [start, start + width])
        m = np.zeros((len(sets), width), np.float32)
        m[owner[lo:hi], code[lo:hi] - start] = 1
        out += m[rows] @ m[cols].T
    return out.astype(np.int64)


def links_of(ids: np.ndarray, sig: np.ndarray, sets: list[np.ndarray], side: np.ndarray, num: int, den: int, slack: float) -> list[tuple[int, int]]:
    """A spanning forest of the links within one tile (all sides 0) or between two."""
    rows, within = np.flatnonzero(side == 0), not side.any()
    cols = rows if within else np.flatnonzero(side)
    size = np.array([len(s) for s in sets])
    guess = estimates(sig[rows], sig[cols])
    fit = (guess >= num / den - slack) & (den * np.minimum(size[rows][:, None], size[cols]) >= num * np.maximum(size[rows][:, None], size[cols]))
    if within:
        fit &= np.arange(len(rows))[:, None] < np.arange(len(cols))
    i, j = np.nonzero(fit)
    order = np.argsort(-guess[i, j], kind="stable")
    i, j = i[order], j[order]
    known = intersections(sets, rows, cols) if len(i) > 8 * len(ids) else None
    if known is not None:
        both = known[i, j]
        ok = den * both >= num * (size[rows[i]] + size[cols[j]] - both)
        i, j = i[ok], j[ok]
    parent, forest = list(range(len(ids))), []

    def top(x: int) -> int:
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in zip(rows[i].tolist(), cols[j].tolist(), strict=True):
        ta, tb = top(a), top(b)
        if ta == tb:
            continue
        if known is None:
            both = len(np.intersect1d(sets[a], sets[b], assume_unique=True))
            if den * both < num * (size[a] + size[b] - both):
                continue
        parent[ta] = tb
        forest.append((int(ids[a]), int(ids[b])))
    return forest


def _compare(frame: pd.DataFrame, k: int, num: int, den: int, slack: float) -> pd.DataFrame:
    import zstandard

    unz, out = zstandard.ZstdDecompressor(), []
    for _, part in frame.groupby(["cluster", "i", "j"], sort=True):
        sets = [Windows(unz.decompress(z)).shingles(k) for z in part["z"]]
        sig = np.stack(part["sig"].to_numpy()).view(np.uint64)
        out += links_of(part["id"].to_numpy(), sig, sets, part["side"].to_numpy(), num, den, slack)
    return pd.DataFrame(out, columns=["a", "b"]).astype("int64")


def near_duplicates(
    docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = 5, num: int = 80, den: int = 100, slack: float = 0.2, tile: int = 512
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept per row of docs; linked if intersection / union >= num / den.

    slack is what an estimate may fall short by: over five standard deviations of it.
    """
    texts = docs.select(F.col(doc_id).cast("long").alias("id"), F.col(text).alias("text"))
    prints = cut(texts.mapInArrow(lambda it: _prints(it, words), PRINTS), "prints")
    full = prints.filter("n_shingles > 0 and id is not null")
    classes = cut(full.groupBy("s1", "s2").agg(F.min("id").alias("rep")), "classes")
    reps = cut(full.join(classes, ["s1", "s2"]).filter("id = rep").dropDuplicates(["id"]).select("id", "sig", "bands"), "reps")

    clusters = candidate_clusters(reps, num / den - slack, tile)
    shape = clusters.groupBy("comp").agg(F.count("*").alias("n")).withColumn("tiles", F.ceil(F.col("n") / F.lit(tile)).cast("int"))
    n_members = clusters.count()
    jobs = even_parts(n_members, 200, 64)
    placed = clusters.join(shape, "comp").select(F.col("node").alias("id"), F.col("comp").alias("cluster"), "tiles", F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int").alias("t"))
    placed = cut(placed, "placed")
    # a small cluster is one tile and shares a job with others; each pair of tiles of a large one is a job
    other = F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))
    work = placed.select("id", "cluster", "tiles", "t", other.alias("o")).select(
        "id", "cluster", F.least("t", "o").alias("i"), F.greatest("t", "o").alias("j"), F.when(F.col("t") <= F.col("o"), 0).otherwise(1).alias("side"),
        F.when(F.col("tiles") == 1, F.concat(F.lit("s"), F.pmod(F.xxhash64("cluster"), F.lit(jobs)))).otherwise(F.concat_ws("-", "cluster", F.least("t", "o"), F.greatest("t", "o"))).alias("job"),
    )
    small = texts.join(placed.select("id"), "id", "left_semi").mapInArrow(_squeeze, "id long, z binary").dropDuplicates(["id"])
    rich = cut(small.join(reps.select("id", "sig"), "id"), "texts")
    links = work.join(rich, "id").groupBy("job").applyInPandas(functools.partial(_compare, k=words, num=num, den=den, slack=slack), "a long, b long")
    comps = components(cut(links, "links"))

    of_class = classes.join(comps.withColumnRenamed("node", "rep"), "rep", "left").select("s1", "s2", F.coalesce("comp", "rep").alias("component_id"))
    out = prints.select("id", "n_shingles", "s1", "s2").join(of_class, ["s1", "s2"], "left")
    component = F.when(F.col("id").isNotNull(), F.coalesce("component_id", "id"))
    release(reps, placed, rich)
    return out.select(F.col("id").alias("doc_id"), "n_shingles", component.alias("component_id"), F.coalesce(component == F.col("id"), F.lit(True)).alias("kept"))


#: The same result by brute force over an inverted index of shingles.
ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_distinct(list_transform(generate_series(1, len(w) - 4), lambda i: array_to_string(w[i:i+4], ' ')))
  WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
e AS (SELECT a AS x, b AS y FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, m.c AS component_id, d.doc_id = m.c AS kept
FROM documents d JOIN (SELECT x, min(y) AS c FROM r GROUP BY x) m ON m.x = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id"""
