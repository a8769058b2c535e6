"""Mixing sources to target weights, in SQL only.

Each source's words are packed into blocks of fixed length. Every output shard draws its
source counts by stratified multinomial sampling: slot i of B takes the uniform (i + U) / B,
so counts follow the weights within one per source and limit, and no table of slots is
needed to draw them. The j-th slot of a source maps to block perm(j mod n) of its n blocks,
a keyed affine permutation that changes when the source has been used up, and slots meet blocks by
(source, block index).

Defined results: null texts and texts without words have size 0 and are taken 0 times;
sources order by code point, null last, and the null source is one of its own; repeated rows
each count; columns beside the three named ones are ignored; an empty table gives an empty
result. A block is used `most` times at the utmost, and so is every document.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from verigraph.llm.common import cut, even_parts, free_name, lined_text, lined_words, word_count

PRIME = 2147483647


def scrambled(x: str, key: str) -> str:
    """SQL for a pseudo-random integer below PRIME from a non-negative integer."""
    y = f"((({x}) % {PRIME}) * 48271 + ({key}) * 69621 + 12345) % {PRIME}"
    return f"(((({y}) * ({y}) + 16807) % {PRIME}) * 39373 + ({key})) % {PRIME}"


#: Primes to step by, a list for first and one for later uses of a source. The
#: product of either exceeds any number of blocks, so one of them does not divide it.
STEPS = ((1000003, 1000033, 1000037), (1299709, 1299721, 1299743))


def _step(n: str, primes: tuple[int, ...]) -> str:
    """SQL for the first prime that does not divide n."""
    return f"CASE WHEN {n} % {primes[0]} <> 0 THEN {primes[0]} WHEN {n} % {primes[1]} <> 0 THEN {primes[1]} ELSE {primes[2]} END"


def plan_sql(weights: tuple[int, ...], share: tuple[int, int], most: int, block: int, shard: int, stripe: int, seed: int) -> str:
    """CTEs from `base` (doc_id, source, size) to `documents_out`, `fragments` and `slots`.

    DIV, LEN_SEQ and EXPLODE_x stand for what engines spell in their own ways.
    """
    num, den = share
    case = "CASE ({}) ".format(f"(row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % {len(weights)}") + " ".join(f"WHEN {i} THEN {w}" for i, w in enumerate(weights)) + " END"
    return f"""
total AS (SELECT greatest(1, (count(*) + {stripe - 1}) DIV {stripe}) AS n_stripes FROM base),
dealt AS (SELECT doc_id, source, size, CAST({scrambled('abs(coalesce(doc_id, 0))', str(seed))} AS BIGINT) % n_stripes AS stripe FROM base CROSS JOIN total),
placed AS (
  SELECT doc_id, source, size, stripe,
    row_number() OVER (PARTITION BY source, stripe ORDER BY doc_id ASC NULLS LAST, size) AS place,
    CAST(sum(size) OVER (PARTITION BY source, stripe ORDER BY doc_id ASC NULLS LAST, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS stop
  FROM dealt),
lengths AS (SELECT source, stripe, CAST(sum(size) AS BIGINT) AS words, (CAST(sum(size) AS BIGINT) + {block - 1}) DIV {block} AS blocks FROM dealt GROUP BY source, stripe),
sources AS (SELECT source, CAST(sum(words) AS BIGINT) AS source_size, CAST(sum(blocks) AS BIGINT) AS n_blocks FROM lengths GROUP BY source),
weighted AS (SELECT source, source_size, n_blocks, {case} AS weight, {most} * source_size AS cap,
    row_number() OVER (ORDER BY source ASC NULLS LAST) AS source_no FROM sources),
levels AS (
  SELECT *, ({num} * CAST(sum(source_size) OVER () AS BIGINT) - {den} * coalesce(CAST(sum(cap) OVER (ORDER BY cap / CAST(weight AS DOUBLE), source_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT), 0))
      / (CAST({den} AS DOUBLE) * CAST(sum(weight) OVER (ORDER BY cap / CAST(weight AS DOUBLE), source_no ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS BIGINT)) AS level
  FROM weighted),
filled AS (SELECT *, max(CASE WHEN level * weight <= cap THEN level END) OVER () AS water FROM levels),
targets AS (SELECT *, CASE WHEN water IS NULL OR water * weight > cap THEN CAST(cap AS DOUBLE) ELSE water * weight END AS target FROM filled),
units AS (SELECT *, CASE WHEN source_size = 0 THEN 0 ELSE CAST(floor(target * n_blocks / source_size * 1024 + 0.5) AS BIGINT) END AS units FROM targets),
limits AS (SELECT *, CAST(sum(units) OVER (ORDER BY source_no ROWS UNBOUNDED PRECEDING) AS BIGINT) AS hi, CAST(sum(units) OVER () AS BIGINT) AS top FROM units),
sized AS (SELECT *, (top + 512) DIV 1024 AS n_slots FROM limits),
shards AS (SELECT source_no, n_blocks, units, hi, top, shard, CASE WHEN n_slots - shard * {shard} < {shard} THEN n_slots - shard * {shard} ELSE {shard} END AS width
  FROM (SELECT *, EXPLODE_SHARDS AS shard FROM sized WHERE n_slots > 0)),
strata AS (SELECT *, (hi * width) DIV top AS s_hi, (hi * width) % top AS r_hi, ((hi - units) * width) DIV top AS s_lo, ((hi - units) * width) % top AS r_lo FROM shards),
drawn AS (SELECT source_no, n_blocks, shard,
    s_hi + CASE WHEN CAST({scrambled(f'shard * {shard} + s_hi', str(seed))} AS DOUBLE) / {PRIME} < r_hi / CAST(top AS DOUBLE) THEN 1 ELSE 0 END
    - s_lo - CASE WHEN CAST({scrambled(f'shard * {shard} + s_lo', str(seed))} AS DOUBLE) / {PRIME} < r_lo / CAST(top AS DOUBLE) THEN 1 ELSE 0 END AS drawn
  FROM strata),
counted AS (SELECT *, CAST(sum(drawn) OVER (PARTITION BY source_no ORDER BY shard ROWS UNBOUNDED PRECEDING) AS BIGINT) - drawn AS begun FROM drawn),
kept AS (SELECT source_no, n_blocks, shard, begun, CASE WHEN begun + drawn > {most} * n_blocks THEN {most} * n_blocks - begun ELSE drawn END AS drawn FROM counted),
numbered AS (SELECT shard, source_no, n_blocks, EXPLODE_SLOTS AS ordinal FROM DEALT_OUT),
stepped AS (SELECT shard, source_no, ordinal, n_blocks, ordinal % n_blocks AS x,
    CASE WHEN ordinal < n_blocks THEN {_step('n_blocks', STEPS[0])} ELSE {_step('n_blocks', STEPS[1])} END AS step,
    {scrambled('source_no * 101 + (ordinal DIV n_blocks)', str(seed))} AS shift FROM numbered),
slots AS (SELECT shard, coalesce(source_no, 0) AS source_no, ordinal, coalesce((x * step + shift) % n_blocks, 0) AS block FROM stepped),
firsts AS (SELECT source, stripe, CAST(sum(blocks) OVER (PARTITION BY source ORDER BY stripe ROWS UNBOUNDED PRECEDING) AS BIGINT) - blocks AS first_block FROM lengths),
settled AS (SELECT p.doc_id, p.size, p.stripe, p.place, p.stop - p.size AS start, p.stop, f.first_block, t.source_no, t.source_size, t.target
  FROM placed p JOIN firsts f ON p.source IS NOT DISTINCT FROM f.source AND p.stripe = f.stripe JOIN sized t ON p.source IS NOT DISTINCT FROM t.source),
pieces AS (SELECT *, EXPLODE_BLOCKS AS piece FROM settled WHERE size > 0),
fragments AS (SELECT doc_id, source_no, stripe, place, first_block + piece AS block,
    CASE WHEN piece * {block} > start THEN piece * {block} ELSE start END - start AS word_from,
    CASE WHEN (piece + 1) * {block} < stop THEN (piece + 1) * {block} ELSE stop END - start AS word_to FROM pieces),
uses AS (SELECT source_no, block, count(*) AS uses FROM slots GROUP BY source_no, block),
takings AS (SELECT /*+ SHUFFLE_MERGE(f, u) */ f.source_no, f.stripe, f.place, CAST(sum((f.word_to - f.word_from) * u.uses) AS BIGINT) AS taken
  FROM fragments f JOIN uses u ON f.source_no = u.source_no AND f.block = u.block GROUP BY f.source_no, f.stripe, f.place),
documents_out AS (SELECT s.doc_id, s.size, s.source_size, s.target, coalesce(t.taken, 0) AS taken
  FROM settled s LEFT JOIN takings t ON s.source_no = t.source_no AND s.stripe = t.stripe AND s.place = t.place)"""


def _spelled(sql: str, spark: bool, block: int, shard: int, tasks: int = 1) -> str:
    ends = {
        "EXPLODE_SHARDS": ("0", f"(n_slots + {shard - 1}) DIV {shard} - 1"),
        "EXPLODE_SLOTS": ("begun", "begun + drawn - 1"),
        "EXPLODE_BLOCKS": (f"start DIV {block}", f"(stop - 1) DIV {block}"),
    }
    for name, (lo, hi) in ends.items():
        sql = sql.replace(name, f"explode(sequence(CAST({lo} AS BIGINT), CAST({hi} AS BIGINT)))" if spark else f"unnest(generate_series(CAST({lo} AS BIGINT), CAST({hi} AS BIGINT)))")
    even = f"(SELECT /*+ REPARTITION({tasks}, source_no, shard) */ * FROM kept WHERE drawn > 0)" if spark else "(SELECT * FROM kept WHERE drawn > 0)"
    sql = sql.replace("DEALT_OUT", even)
    return sql if spark else sql.replace(" DIV ", " // ")


def mix_sources(
    docs: DataFrame,
    part: str = "documents_out",
    weights: tuple[int, ...] = (3, 1, 2),
    share: tuple[int, int] = (3, 2),
    most: int = 2,
    block_words: int = 64,
    shard_slots: int = 1024,
    stripe_docs: int = 256,
    seed: int = 17,
    doc_id: str = "doc_id",
    source: str = "source",
    text: str = "text",
) -> DataFrame:
    """One table of the mix.

    documents_out: doc_id, size, source_size, target, taken per row of docs. fragments: the
    words [word_from, word_to) of a document that a block (source_no, block) holds. slots: the
    mixed corpus as (shard, source_no, ordinal, block); a slot's words are its block's
    fragments by (stripe, place). Documents are dealt to stripes of about stripe_docs, each
    packed by itself, so no task holds a whole source; the tables of sources are a row a source.
    """
    base = cut(docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(source).cast("string").alias("source"), word_count(F.col(text)).alias("size")), "sizes")
    words = base.agg(F.sum("size")).first()[0] or 0
    tasks = even_parts(words * share[0] // share[1] // block_words, 250_000, 8)  # slots are made in so many tasks
    sql = plan_sql(weights, share, most, block_words, shard_slots, stripe_docs, seed).replace("FROM base", "FROM {base}")
    return docs.sparkSession.sql(f"WITH {_spelled(sql, True, block_words, shard_slots, tasks).lstrip()} SELECT * FROM {part}", base=base)


#: For mix_sources: the taken words of a row of docs, and which row it is among those of equal source, id and size.
RUNS = """(SELECT t.source, s.doc_id, s.size, s.nth, r.runs
  FROM (SELECT *, row_number() OVER (PARTITION BY source_no, stripe, doc_id, size ORDER BY place) AS nth FROM settled) s
  JOIN (SELECT /*+ SHUFFLE_MERGE(f, u) */ f.source_no, f.stripe, f.place, sort_array(collect_list(struct(f.word_from, f.word_to, u.uses))) AS runs
    FROM fragments f JOIN uses u ON f.source_no = u.source_no AND f.block = u.block GROUP BY f.source_no, f.stripe, f.place) r
  ON s.source_no = r.source_no AND s.stripe = r.stripe AND s.place = r.place
  JOIN sized t ON s.source_no = t.source_no)"""


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs as the mix takes them: a row per use, its text cut to the words taken so often at least.

    A text taken whole stays as it is. Of others words keep the line feeds between them and one
    space for other white space; where words are left out, a line feed stands. n_chars, if there
    is one, is that of the new text. Rows without words are not in the mix. Equal rows are uses of
    their own, and a null id, or a column of any name, is no matter. options are those of mix_sources.
    """
    doc_id, source, text = (options.get(x, x) for x in ("doc_id", "source", "text"))
    runs = cut(mix_sources(docs, RUNS, **options), "runs")
    own = {x: free_name(docs, f"mix_{x}") for x in ("source", "id", "size", "nth", "words", "use", "runs")}
    c = lambda x: F.col(own[x])
    was = F.col(f"`{text}`")
    same = Window.partitionBy(own["source"], own["id"], own["size"]).orderBy(F.xxhash64(was), was)
    keyed = docs.withColumns({own["source"]: F.col(f"`{source}`").cast("string"), own["id"]: F.col(f"`{doc_id}`").cast("long"), own["size"]: word_count(was)})
    keyed = keyed.filter(c("size") > 0).withColumn(own["nth"], F.row_number().over(same))
    taken = runs.select(*[F.col(x).alias(free_name(keyed, f"run_{x}")) for x in ("source", "doc_id", "size", "nth", "runs")])
    sides = list(zip((*(own[x] for x in ("source", "id", "size", "nth")), None), taken.columns, strict=True))
    hit = functools.reduce(lambda x, y: x & y, [F.col(mine).eqNullSafe(F.col(other)) for mine, other in sides if mine])
    both = keyed.join(taken, hit).withColumnRenamed(taken.columns[-1], own["runs"]).drop(own["nth"], *taken.columns[:-1])
    uses = F.sequence(F.lit(1).cast("long"), F.array_max(F.transform(c("runs"), lambda x: x["uses"])))
    used = both.withColumn(own["use"], F.explode(uses)).withColumn(own["runs"], F.filter(c("runs"), lambda x: x["uses"] >= c("use")))
    # neighbouring runs as one: each goes to its start, or joins the one before
    step = lambda out, x: F.when(
        (F.size(out) > 0) & (F.try_element_at(out, F.lit(-1))["b"] == x["word_from"]),
        F.concat(F.slice(out, 1, F.greatest(F.size(out) - 1, F.lit(0))), F.array(F.struct(F.try_element_at(out, F.lit(-1))["a"].alias("a"), x["word_to"].alias("b")))),
    ).otherwise(F.concat(out, F.array(F.struct(x["word_from"].alias("a"), x["word_to"].alias("b")))))
    used = used.withColumn(own["runs"], F.aggregate(c("runs"), F.array().cast("array<struct<a:bigint,b:bigint>>"), step))
    whole = (F.size(c("runs")) == 1) & (c("runs")[0]["a"] == 0) & (c("runs")[0]["b"] == c("size"))
    used = used.withColumn(own["words"], F.when(~whole, lined_words(was)))
    piece = lambda x: lined_text(F.slice(c("words"), (x["a"] + 1).cast("int"), (x["b"] - x["a"]).cast("int")))
    out = used.withColumn(text, F.when(whole, was).otherwise(F.array_join(F.transform(c("runs"), piece), "\n")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length(f"`{text}`").cast(dict(docs.dtypes)["n_chars"]))
    return out.select(*[f"`{x}`" for x in docs.columns])


def mix_sql(block_words: int = 64, shard_slots: int = 1024) -> str:
    """The same mix over `documents` for DuckDB."""
    sql = plan_sql((3, 1, 2), (3, 2), 2, block_words, shard_slots, 256, 17)
    base = r"base AS (SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents)"
    return f"WITH {base}, {_spelled(sql, False, block_words, shard_slots).lstrip()} SELECT * FROM documents_out"
