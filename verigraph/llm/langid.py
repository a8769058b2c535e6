"""Language identification by error-correcting output codes.

Every language gets a codeword; one binary classifier per bit, linear in hashed byte
n-grams of the lower-cased text, tells the languages with that bit from those without. The
n-gram counts are summed per language over partitions, and a bit's weights are the log ratio
of the two pooled distributions. Decoding sums each bit's logistic loss, weighted by how
well the bit did on training rows, and takes the codeword of least loss; a margin below
`unsure` flags ambiguity.

Learns from at most `bound` rows per language, those with the smallest hash of their id, a
documented parameter; whole texts throughout.

Defined results: null texts, and texts without a letter, are `und` with score 0; languages
that are null are not learned; with nothing learned all texts are `und`; rows that repeat an
id are predicted each; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from itertools import product

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from verigraph.llm.common import cut

SLOTS = 1 << 14
_LETTER = regex.compile(r"\p{L}")
_MIX = (np.uint32(2654435761), np.uint32(2246822519), np.uint32(3266489917))


def grams(text: str) -> np.ndarray:
    """Hashed slots of the byte 1-, 2- and 3-grams of a lower-cased text."""
    raw = np.frombuffer(text.lower().encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    one = raw
    two = raw[:-1] | (raw[1:] << np.uint32(8))
    three = two[:-1] | (raw[2:] << np.uint32(16)) if len(raw) > 2 else np.zeros(0, np.uint32)
    return np.concatenate([((x + np.uint32(i)) * m) >> np.uint32(18) for i, (x, m) in enumerate(zip((one, two, three), _MIX, strict=True))]).astype(np.int64)


def codewords(n: int, bits: int = 15, seed: int = 3) -> np.ndarray:
    """n codewords of +1 / -1: all splits for few languages, else random ones far apart."""
    if n <= 1:
        return np.ones((n, 1))
    if n <= 5:
        splits = [s for s in product((1, -1), repeat=n) if s[0] == 1 and -1 in s]
        return np.array(splits, float).T
    rng, bits = np.random.default_rng(seed), max(bits, int(np.ceil(6 * np.log2(n))))
    tries = [rng.choice([-1.0, 1.0], (n, bits)) for _ in range(64)]
    return max(tries, key=lambda c: (bits - np.abs(c @ c.T - 2 * bits * np.eye(n))).min())


def _count(batches: Iterator[pa.RecordBatch], langs: list[str]) -> Iterator[pa.RecordBatch]:
    total = np.zeros((len(langs), SLOTS))
    at = {x: i for i, x in enumerate(langs)}
    for batch in batches:
        for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            total[at[lang]] += np.bincount(grams(text), minlength=SLOTS)
    yield pa.RecordBatch.from_arrays([pa.array(list(range(len(langs))), pa.int32()), pa.array([x.tobytes() for x in total], pa.binary())], names=["lang", "m"])


class Decoder:
    def __init__(self, langs: list[str], counts: np.ndarray, codes: np.ndarray, trust: np.ndarray | None = None):
        self.langs, self.codes = langs, codes
        share = (counts + 0.05) / (counts + 0.05).sum(1, keepdims=True)
        weights = []
        for bit in codes.T:
            yes, no = (share[bit == s].mean(0) if (bit == s).any() else np.full(SLOTS, 1 / SLOTS) for s in (1, -1))
            weights.append(np.log(yes) - np.log(no))
        self.weights = np.array(weights, np.float32).T
        self.trust = np.ones(codes.shape[1]) if trust is None else trust

    def margins(self, text: str) -> np.ndarray:
        """Mean log ratio of each bit's classifier, scaled by the square root of the text's length up to a bound."""
        g = grams(text)
        counts = np.bincount(g, minlength=SLOTS)
        at = np.flatnonzero(counts)
        return (counts[at] @ self.weights[at]) / len(g) * min(40.0, np.sqrt(len(g)))

    def decode(self, margins: np.ndarray) -> tuple[int, float, float]:
        """Language, score in 0..1, and the gap of its loss to the next one's."""
        loss = (self.trust * np.logaddexp(0, -self.codes * margins)).sum(1)
        p = np.exp(loss.min() - loss)
        order = np.argsort(loss, kind="stable")
        gap = loss[order[1]] - loss[order[0]] if len(loss) > 1 else np.inf
        return int(order[0]), float(1 / p.sum()), float(gap)


def fit(train: DataFrame, langs: list[str]) -> Decoder:
    """From rows (lang, text)."""
    codes = codewords(len(langs))
    parts = train.mapInArrow(functools.partial(_count, langs=langs), "lang int, m binary")

    def add(frame):
        import pandas as pd

        return pd.DataFrame({"lang": frame["lang"].iloc[:1], "m": [sum(np.frombuffer(x) for x in frame["m"]).tobytes()]})

    rows = parts.groupBy("lang").applyInPandas(add, "lang int, m binary").collect()  # one row a language
    counts = np.zeros((len(langs), SLOTS))
    for r in rows:
        counts[r["lang"]] = np.frombuffer(r["m"])
    bare = Decoder(langs, counts, codes)

    def hits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        right, n = np.zeros(codes.shape[1]), 0
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                right, n = right + (bare.margins(text) * codes[langs.index(lang)] > 0), n + 1
        yield pa.RecordBatch.from_arrays([pa.array([[*right.tolist(), float(n)]], pa.list_(pa.float64()))], names=["m"])

    total = np.zeros(codes.shape[1] + 1)
    summed = train.mapInArrow(hits, "m array<double>").select(F.posexplode("m").alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v")).collect()
    for r in summed:
        total[r["i"]] = r["v"]
    error = (total[-1] - total[:-1] + 0.5) / (total[-1] + 1)
    return Decoder(langs, counts, codes, np.clip(np.log((1 - error) / error), 0.05, None))


def identify(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", bound: int = 3000, unsure: float = 1.0) -> DataFrame:
    """doc_id, held_out, lang_pred, score, ambiguous per row of docs. Learns only from ids whose crc32 mod 4 is not 2."""
    crc = F.crc32(F.col("id").cast("string").cast("binary"))
    base = docs.select(F.col(doc_id).alias("id"), F.col(text).alias("text"), F.col(lang).alias("lang"))
    known = base.filter(F.col("lang").isNotNull() & (F.length("text") > 0) & (F.pmod(crc, F.lit(4)) != 2))
    # a hash threshold before the exact cut keeps the sort near the bound
    per = {r["lang"]: r["count"] for r in known.groupBy("lang").count().collect()}  # one row a language
    langs = sorted(per)
    if not langs:
        return base.select(F.col("id").cast("long").alias("doc_id"), F.coalesce(F.pmod(crc, F.lit(4)) == 2, F.lit(False)).alias("held_out"), F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(True).alias("ambiguous"))
    limit = F.create_map(*[F.lit(x) for k, n in per.items() for x in (k, int(min(1.0, 1.2 * (bound + 200) / n) * 1_000_000))])
    near = known.withColumn("o", F.pmod(F.xxhash64("id"), F.lit(1_000_000))).filter(F.col("o") < F.element_at(limit, F.col("lang")))
    place = F.row_number().over(Window.partitionBy("lang").orderBy("o", "id"))
    train = cut(near.select("id", "lang", "o").withColumn("place", place).filter(F.col("place") <= bound).select(F.col("id").alias("i2"), F.col("lang").alias("l2")).distinct(), "chosen")
    train = cut(near.join(train, (F.col("id") == F.col("i2")) & (F.col("lang") == F.col("l2"))).select("lang", "text").repartition(12), "labelled")
    model = fit(train, langs)

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pred, score, vague = [], [], []
            for t in batch.column(1).to_pylist():
                if not t or not _LETTER.search(t):
                    pred.append("und"), score.append(0.0), vague.append(True)
                    continue
                best, p, gap = model.decode(model.margins(t))
                pred.append(model.langs[best]), score.append(min(1.0, max(0.0, p))), vague.append(gap < unsure)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(vague, pa.bool_())], names=["id", "lang_pred", "score", "ambiguous"])

    out = cut(base.select("id", "text").mapInArrow(apply, "id long, lang_pred string, score double, ambiguous boolean"), "languages")
    return out.select(F.col("id").alias("doc_id"), F.coalesce(F.pmod(crc, F.lit(4)) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score", "ambiguous")
