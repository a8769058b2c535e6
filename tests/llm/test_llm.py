"""Operators against brute force on small fixtures, and their edge cases."""

import hashlib
import math
import random
import re

import duckdb
import numpy as np
import pytest

from verigraph.llm import chat_format, common, embed_dedup, html_extract, langid, minhash_dedup, mixing, packing, quality, queries, substring_dedup, topk_search
from verigraph.llm.common import Windows, components, utf8_words

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def doc_rows():
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcde") for _ in range(rng.randrange(2, 6)))
    base = [word() for _ in range(120)]
    out = [(0, None), (1, ""), (2, "  \t\n "), (3, "one two"), (4, "One two"), (5, "one  two"), (6, "x"), (7, "x")]
    for i in range(8, 20):
        w = list(base)
        for _ in range(i % 5):
            w[rng.randrange(120)] = word()
        out.append((i, " ".join(w)))
    out += [(20, " ".join(base)), (21, "\n".join(base)), (22, " ".join(word() for _ in range(20000))), (23, " ".join(base[:40] + [word() for _ in range(60)]))]
    return [(i, t, "en", f"s{i % 3}" if i % 7 else None, 0) for i, t in out]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(doc_rows(), DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def twin(df, sql, **tables):
    con = duckdb.connect()
    for name, frame in tables.items():
        con.register(name, frame.toArrow())
    rel = con.execute(sql)
    names = [c[0] for c in rel.description]
    cols = sorted(df.columns)
    assert sorted(names) == cols
    want = sorted(str([r[names.index(c)] for c in cols]) for r in rel.fetchall())
    assert sorted(str([r[c] for c in cols]) for r in df.collect()) == want


def test_windows_do_not_depend_on_position():
    a, b = Windows(utf8_words("p q r s t")), Windows(utf8_words("zz  p q\tr s t"))
    assert set(a.hashes(3).tolist()) <= set(b.hashes(3).tolist())
    assert len(set(Windows(utf8_words("a b a b a b")).hashes(2).tolist())) == 2


def test_components_of_a_path(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101)], "a long, b long")
    got = {r["node"]: r["comp"] for r in components(e).collect()}
    assert all(got[i] == 0 for i in range(41)) and got[101] == 100


def test_minhash(docs, none):
    twin(minhash_dedup.near_duplicates(docs, num=85), minhash_dedup.ORACLE, documents=docs)
    assert minhash_dedup.near_duplicates(none).count() == 0


def test_minhash_candidates(spark):
    """In tiles of four, clusters are those of all pairs that share a bucket and may be linked; unlike members of a bucket are tied by nothing."""
    rng, rows = np.random.default_rng(3), []
    bases = [rng.integers(0, 1 << 62, 120, dtype=np.uint64) for _ in range(4)]
    for i in range(60):
        own = bases[i % 4].copy()
        own[: int(rng.integers(0, 70))] = rng.integers(0, 1 << 62, dtype=np.uint64)
        other = np.concatenate([own, bases[(i + 1) % 4][: int(rng.integers(0, 60))]])
        low = minhash_dedup.minima(np.unique(other))
        rows.append((i, minhash_dedup.packed(low).view(np.int64).tolist(), minhash_dedup.band_keys(low).view(np.int64).tolist()))
    sig = np.array([r[1] for r in rows], np.int64).view(np.uint64)
    guess, least = minhash_dedup.estimates(sig, sig), 0.6
    up, chance = list(range(60)), 0
    for i in range(60):
        for j in range(i):
            if set(rows[i][2]) & set(rows[j][2]):
                chance += guess[i, j] < least
                if guess[i, j] >= least:
                    a, b = up[i], up[j]
                    up = [min(a, b) if x in (a, b) else x for x in up]
    reps = spark.createDataFrame(rows, "id long, sig array<long>, bands array<long>")
    got = {r["node"]: r["comp"] for r in minhash_dedup.candidate_clusters(reps, least, 4).collect()}
    assert chance > 0 and len(set(up)) < 60
    # groups of a pivot may hold pairs without a bucket of their own, so classes can only be wider
    for i in range(60):
        for j in range(i):
            if up[i] == up[j]:
                assert got[i] == got[j]
    assert all(guess[i, [j for j in range(60) if j != i and got.get(j) == c]].max() >= least for i, c in got.items())


def test_minhash_tiles_equal_pairs():
    rng = np.random.default_rng(1)
    base = np.arange(1000, dtype=np.uint64) * np.uint64(7919)
    sets = [np.unique(np.concatenate((rng.choice(base, 900, replace=False), rng.integers(1 << 40, 1 << 41, 60, dtype=np.uint64)))) for _ in range(30)]
    sig = np.stack([minhash_dedup.packed(minhash_dedup.minima(s)) for s in sets])
    got = minhash_dedup.links_of(np.arange(30), sig, sets, np.zeros(30, int), 80, 100, 0.3)
    up = list(range(30))
    top = lambda x: x if up[x] == x else top(up[x])
    for a, b in got:
        up[top(a)] = top(b)
    for i in range(30):
        for j in range(i):
            both = len(np.intersect1d(sets[i], sets[j]))
            if both / (len(sets[i]) + len(sets[j]) - both) >= 0.8:
                assert top(i) == top(j)


def test_substring(docs, none):
    twin(substring_dedup.digest(docs), substring_dedup.ORACLE, documents=docs)
    assert substring_dedup.digest(none).count() == 0
    kept = substring_dedup.substring_dedup(docs)
    assert kept.columns == docs.columns and kept.count() == docs.count()


@pytest.mark.parametrize("period", [3, 7, 13])
def test_difference_covers(period):
    d = substring_dedup.COVERS[period]
    assert {(a - b) % period for a in d for b in d} == set(range(period))


def test_mixing(docs, none):
    twin(mixing.mix_sources(docs, block_words=8, shard_slots=16), mixing.mix_sql(8, 16), documents=docs)
    assert mixing.mix_sources(none).count() == 0
    rows = mixing.mix_sources(docs, block_words=8).collect()
    assert len(rows) == docs.count() and all(r["taken"] <= 2 * r["size"] for r in rows)
    total = sum(r["size"] for r in rows)
    assert math.isclose(sum({(r["source_size"], r["target"]): r["target"] for r in rows}.values()), 1.5 * total)


def test_mixed_documents(spark, docs, sf):
    import corpus_pipeline as p

    rows = {r["doc_id"]: r["text"] for r in docs.collect()}
    want = {r["doc_id"]: r["taken"] for r in mixing.mix_sources(docs, block_words=8, shard_slots=16).collect()}
    got = {}
    for r in mixing.mixed_documents(docs, block_words=8, shard_slots=16).collect():
        got.setdefault(r["doc_id"], []).append(r)
        assert all(" ".join(x.split()) in " ".join(rows[r["doc_id"]].split()) for x in r["text"].split("\n")) and r["n_chars"] == len(r["text"])
    assert {k: sum(len(r["text"].encode().split()) for r in v) for k, v in got.items()} == {k: v for k, v in want.items() if v}
    twice = spark.createDataFrame([(1, "a b c", "en", "s", 5), (1, "d e f", "en", "s", 5), (None, "g h", "en", "s", 3)], docs.schema)
    assert sum(len(r["text"].encode().split()) for r in mixing.mixed_documents(twice).collect()) == sum(r["taken"] for r in mixing.mix_sources(twice).collect())
    # words of every source in the stage's own output against its target
    table = spark.read.parquet(f"{sf}/documents.parquet")
    source = {r["doc_id"]: r["source"] for r in table.collect()}
    target = {source[r["doc_id"]]: r["target"] for r in mixing.mix_sources(table).collect()}
    words = dict.fromkeys(target, 0)
    for r in p.mixing_stage(spark, table, sf).collect():
        words[r["source"]] += len(r["text"].encode().split())
    assert all(abs(words[s] - target[s]) <= 0.05 * target[s] + 192 for s in target)


def test_slots_use_every_block_at_most_twice(docs):
    used = mixing.mix_sources(docs, "slots", block_words=8).groupBy("source_no", "block").count().collect()
    assert max(r["count"] for r in used) <= 2


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "a<|im_end|>\\<|im_start|>\\\\"), (1, 1, "assistant", None), (2, 0, "sys%0A\n", "x\n"), (2, 0, "a", "tie"), (None, 3, None, "")]
    c = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r["ts"] for r in chat_format.format_chat(c).select("conv_id", chat_format.parse_chat(chat_format.F.col("formatted")).alias("ts")).collect()}
    assert [tuple(t) for t in got[1]] == [("user", rows[0][3]), ("assistant", "")]
    assert [tuple(t) for t in got[2]] == [("a", "tie"), ("sys%0A\n", "x\n")]
    assert [tuple(t) for t in got[None]] == [("", "")]
    digest = {r["conv_id"]: r for r in chat_format.read_back(chat_format.format_chat(c)).collect()}
    assert digest[2]["turns_sha256"] == hashlib.sha256("a\ntie\nsys%0A\n\nx\n\n".encode()).hexdigest()


def test_chat_layouts(spark):
    j = spark.createDataFrame([(1, '{"messages":[{"role":"user","content":"q"},{"role":"assistant","content":null}]}'), (2, '{"instruction":"i","input":"z","output":"o"}'), (3, "no"), (4, None)], "id long, raw string")
    got = {(r["conv_id"], r["turn"]): (r["layout"], r["role"], r["text"]) for r in chat_format.turns_from_json(j, "raw", "id").collect()}
    assert got[(2, 0)] == ("instruction", "user", "i\n\nz") and got[(3, None)][0] is None
    pairs = spark.createDataFrame([(1, "p", "r")], "conv_id long, prompt string, response string")
    assert chat_format.layout_of(pairs) == "prompt_response" and chat_format.canonical_turns(pairs).count() == 2


def test_chat_layouts_contained(spark):
    raw = [
        '{"id":7,"messages":[{"role":"user","content":"q","name":"n"},{"role":"assistant","content":null,"tool_calls":[{"f":1}]}],"source":"s"}',
        '{"id":7,"prompt":"[INST] p","response":"r","system":null}',
        '{"instruction":"i","input":null,"output":"o","source":{"a":1}}',
        '{"messages":[]}',
        '{"messages":[],"question":"q","answer":"a"}',
        '{"conversations":[{"from":"human","value":"h","weight":1}],"id":"x"}',
        '{"prompt":{"a":1},"response":"r"}',
    ]
    j = spark.createDataFrame(list(enumerate(raw)), "id long, raw string")
    got = {(r["conv_id"], r["turn"]): (r["layout"], r["role"], r["text"]) for r in chat_format.turns_from_json(j, "raw", "id").collect()}
    assert got == {
        (0, 0): ("messages", "user", "q"), (0, 1): ("messages", "assistant", ""),
        (1, 0): ("prompt_response", "user", "[INST] p"), (1, 1): ("prompt_response", "assistant", "r"),
        (2, 0): ("instruction", "user", "i"), (2, 1): ("instruction", "assistant", "o"),
        (3, None): ("messages", None, None),
        (4, 0): ("question_answer", "user", "q"), (4, 1): ("question_answer", "assistant", "a"),
        (5, 0): ("from_value", "user", "h"), (6, None): (None, None, None),
    }


def test_embeddings(spark):
    rng = np.random.default_rng(2)
    base = rng.standard_normal((6, 16))
    rows = [(i, (base[i % 6] + rng.standard_normal(16) * 0.2).tolist(), 0) for i in range(60)]
    rows += [(60, rows[0][1], 0), (61, None, 0), (62, [0.0] * 16, 0), (63, [float("nan")] * 16, 0), (64, [None] + [1.0] * 15, 0), (65, [], 0), (66, [1.0, 2.0], 0)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    twin(embed_dedup.near_embeddings(v, tile=16), embed_dedup.ORACLE, embeddings=v)
    assert embed_dedup.near_embeddings(v.limit(0)).count() == 0


def test_top_k(spark):
    rng = np.random.default_rng(3)
    rows = [(i, rng.integers(-3, 3, 8).astype(float).tolist(), 0) for i in range(120)] + [(200, None, 0), (250, [float("inf")] * 8, 0)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    twin(topk_search.top_products(v), topk_search.ORACLE, embeddings=v)
    assert topk_search.top_products(v.limit(0)).count() == 0


def test_html():
    page = '<html><body><nav>menu</nav><div class="ad">buy</div><article class="x"><header><h1>T &amp; U</h1></header><p>a <b>b</b>\n c<p>d<aside>no</aside><form>f</form><script>"</article>"</script><div class="comments"><p>hm</p></div></article><footer>&copy;</footer>'
    assert html_extract.main_text(page) == "T & U\na b c\nd"
    assert html_extract.main_text(None) == "" and html_extract.main_text("<p>x") == "x"


def test_wrappers_accept_their_pages():
    pages = ["<article><h1>a</h1><p>b</p></article>", "<article><h1>a</h1><p>b</p><p>c</p><p>d</p></article>", "<article><p>b</p></article><footer>z</footer>"]
    streams = [html_extract.json.dumps(html_extract.fold(html_extract.skeleton(p))) for p in pages]
    w = html_extract.infer(streams)
    assert all(html_extract.accepts(w, [[x, False] for x in html_extract.json.loads(s)]) for s in streams)
    assert html_extract.root_of(w) == "article"


def test_html_table(spark):
    p = spark.createDataFrame([(1, "http://h/x", "<article><p>a&lt;</p></article>"), (2, None, None), (3, "http://h/y", "")], "page_id long, url string, html string")
    assert {r["page_id"]: r["text"] for r in html_extract.extract_main_text(p).collect()} == {1: "a<", 2: "", 3: ""}


def test_html_slots(spark):
    page = lambda i: f'<html><body><div class="top">Our site</div><div><h2>Title {i}</h2><p>Text {i}</p><p>More {i}</p></div><div class="end">All rights</div></body></html>'
    rows = [(i, "http://h/x", page(i)) for i in range(6)]
    rows += [(10 + i, "http://a/x", f"<article><h1>T{i}</h1><p>b{i}</p><div>Read on</div></article>") for i in range(6)]
    rows += [(20 + i, "http://w/x", f'<div class="header"><p>words {i}</p></div><footer>f {i}</footer>') for i in range(6)]
    rows += [(30, "http://one/x", page(0))]
    p = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in html_extract.extract_main_text(p).collect()}
    assert got[2] == "Title 2\nText 2\nMore 2" and got[13] == "T3\nb3" and got[24] == "words 4"
    assert got[30] == "Our site\nTitle 0\nText 0\nMore 0\nAll rights"  # one page tells no template


def test_quality(spark, sf):
    d, l = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = quality.score_quality(d, l)
    both = got.join(l, "doc_id").select("predicted", "quality").collect()
    assert got.count() == d.count() and sum(r[0] == r[1] for r in both) / len(both) > 0.9
    assert quality.score_quality(d, l.limit(0)).count() == d.count()
    knots, levels = quality.isotonic(np.array([1.0, 2, 3, 4]), np.array([0.0, 1, 0, 1]))
    assert (np.diff(levels) >= 0).all() and len(knots) == 3


def test_language(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    odd = spark.createDataFrame([(-1, None, None), (-2, "123 !", None)], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r["lang_pred"] for r in langid.identify(d.unionByName(odd)).collect()}
    want = {r["doc_id"]: r["lang"] for r in d.collect()}
    assert got[-1] == got[-2] == "und" and sum(got[k] == v for k, v in want.items()) / len(want) > 0.97
    assert {r["lang_pred"] for r in langid.identify(odd).collect()} == {"und"}
    codes = langid.codewords(9)
    assert min((codes[i] != codes[j]).sum() for i in range(9) for j in range(i)) >= 3


def test_packing(docs, none):
    rows = packing.pack_documents(docs, (16, 64, 256)).collect()
    bins = {}
    for r in rows:
        if r["bin"] is not None:
            bins.setdefault((r["bin"], r["bin_length"]), []).append((r["offset"], r["length"]))
    for (_, length), parts in bins.items():
        parts.sort()
        assert all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:], strict=False))
        fill = sum(n for _, n in parts)
        assert fill <= length == min(c for c in (16, 64, 256) if c >= fill)
    sizes = {i: len((t or "").encode().split()) for i, t, *_ in doc_rows()}
    got = {}
    for r in rows:
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + r["length"]
    assert got == sizes
    assert packing.pack_documents(none).count() == 0


def test_chat_query(spark, sf):
    twin(queries.op2_chat_format(spark, sf), queries.CHAT_SQL, conversations=spark.read.parquet(f"{sf}/conversations.parquet"))


def test_pipeline(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = p.quality_stage(spark, docs, sf)
    assert 0.8 * docs.count() < kept.count() <= docs.count() and kept.columns == docs.columns
    single = p.near_dedup_stage(spark, docs, sf)
    assert 0 < single.count() < docs.count()
    left = p.substring_stage(spark, docs, sf)
    want = {r["doc_id"]: r for r in substring_dedup.digest(docs).collect()}
    assert all(len((r["text"] or "").split()) == want[r["doc_id"]]["n_words"] - want[r["doc_id"]]["n_removed"] for r in left.collect())
    mixed = p.mixing_stage(spark, docs, sf).groupBy("doc_id").count().collect()
    assert max(r["count"] for r in mixed) <= 2
    assert p.run(spark, sf).count() > 0


ODD = "é a\tb\r\n\n c \x0b d\x0c\n"


def test_word_columns_equal_patterns(spark):
    texts = [None, "", " ", "\n", "a", " a b ", "a  b\t\tc", ODD, "\n\na\n b\n\n\nc\n", "\x01 \x02", "x" * 5000]
    df = spark.createDataFrame(list(enumerate(texts)), "i long, t string")
    from pyspark.sql import functions as F

    for r in df.select("t", common.words_column(F.col("t")).alias("w"), common.word_count(F.col("t")).alias("n"), common.lined_text(common.lined_words(F.col("t"))).alias("l")).collect():
        words = re.findall(r"[^\x20\x09-\x0D]+", r["t"] or "")
        assert r["w"] == " ".join(words) and r["n"] == len(words) and re.findall(r"[^\x20\x09-\x0D]+", r["l"]) == words
    assert df.filter("i = 8").select(common.lined_text(common.lined_words(F.col("t"))).alias("l")).first()["l"] == "a\nb\n\n\nc"


def links_by_hand(rows, threshold=0.9):
    v = {i: np.asarray(x, float) for i, (_, x) in enumerate(rows)}
    unit = {i: x / np.linalg.norm(x) for i, x in v.items()}
    return {i: {j for j in v if j != i and len(v[i]) == len(v[j]) and unit[i] @ unit[j] >= threshold} for i in v}


def test_embeddings_in_waves(spark, monkeypatch):
    """Tile pairs are sent in waves of bounded size, with the links of one wave; single precision is kept as it is."""
    rng = np.random.default_rng(3)
    rows = [(i, x.tolist()) for i, x in enumerate(rng.standard_normal((8, 8))[rng.integers(0, 8, 120)] + rng.standard_normal((120, 8)) * 0.15)]
    df, cuts, plain = spark.createDataFrame(rows, "vec_id long, embedding array<float>"), [], embed_dedup.cut
    monkeypatch.setattr(embed_dedup, "cut", lambda x, label: (cuts.append(label), plain(x, label))[1])
    want = sorted(map(tuple, embed_dedup.near_embeddings(df, tile=16).collect()))
    assert cuts.count("found") == 1 and any(r[1] for r in want)
    assert sorted(map(tuple, embed_dedup.near_embeddings(df, tile=16, wave=100_000).collect())) == want
    assert 3 < cuts.count("found") < 40


@pytest.mark.parametrize("dim", [2, 4, 8])
def test_embeddings_at_cell_borders(spark, dim):
    """Pairs whose distance within blocks of one or two coordinates is as large as the bound, or nearly."""
    rng = np.random.default_rng(dim)
    back = embed_dedup.rotation(dim).T
    rows, m = [], min(4, dim)
    for _ in range(60):
        z = rng.standard_normal(dim)
        z /= np.linalg.norm(z)
        step = rng.standard_normal(dim)
        for a, b in zip(embed_dedup.edges_of(dim, m), embed_dedup.edges_of(dim, m)[1:], strict=False):
            step[a:b] *= np.sqrt(embed_dedup.limit(0.9, m) * rng.choice([1.0, 1 - 1e-7, 1 + 1e-7, 0.97])) / np.linalg.norm(step[a:b])
        rows += [(z @ back).tolist(), ((z + step * rng.choice([0.5, 0.9, 1.0])) @ back).tolist()]
    rows = [(i, x) for i, x in enumerate(rows)]
    got = {r["vec_id"]: r["n_links"] for r in embed_dedup.near_embeddings(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), tile=16).collect()}
    assert got == {i: len(x) for i, x in links_by_hand(rows).items()}


def test_embeddings_repeated_ids_and_clashing_names(spark):
    a, b, far = [1.0, 0.0, 0.2], [1.0, 0.1, 0.2], [0.0, 1.0, 0.0]
    rows = [(5, a, 1, "x"), (5, a, 2, "y"), (5, far, 3, "z"), (3, b, 4, "w"), (None, a, 5, None), (9, [1e200, 0.0, 2e199], 6, "big")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, id long, h string")
    got = sorted((r["vec_id"] or -1, r["n_links"], r["component_id"], r["kept"]) for r in embed_dedup.near_embeddings(df).collect())
    assert got == [(-1, 0, None, True), (3, 3, 3, True), (5, 0, 5, True), (5, 3, 3, False), (5, 3, 3, False), (9, 3, 3, False)]


def test_top_k_over_many_tiles(spark, monkeypatch):
    monkeypatch.setattr(topk_search, "QUERY_TILE", 4)
    monkeypatch.setattr(topk_search, "ROW_TILE", 16)
    rng = np.random.default_rng(8)
    rows = [(i, rng.integers(-9, 9, 12).astype(float).tolist()) for i in range(300)] + [(50, [9.0] * 12), (7, [1.0, 2.0]), (100, None)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("cutoff", queries.F.lit(1)).withColumn("dim", queries.F.lit("d"))
    least = {i: min(x for j, x in rows if j == i and x is not None) for i in {i for i, x in rows if x is not None}}
    want = set()
    for q in (i for i in least if i % 50 == 0):
        scored = [(-sum(int(np.floor(256 * a)) * int(np.floor(256 * b)) for a, b in zip(least[q], x, strict=True)), i) for i, x in rows if x is not None and i != q and len(x) == len(least[q])]
        want |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(sorted(scored)[:5])}
    got = [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in topk_search.top_products(v).collect()]
    assert set(got) == want and len(got) == len(want)


def test_closed_columns_hold_no_entry():
    rng = np.random.default_rng(5)
    q, c = rng.integers(-50, 50, (6, 16)), rng.integers(-50, 50, (400, 16))
    c[:300, 4:] = 0
    full = q @ c.T
    cutoffs = np.sort(full, axis=1)[:, -5].astype(float)
    cols, total, some = topk_search.open_scores(q, c, cutoffs, 4)
    assert len(cols) < 400 and (total == full[:, cols]).all()
    closed = np.setdiff1d(np.arange(400), cols)
    assert (full[:, closed] < cutoffs[:, None]).all() and some[total >= cutoffs[:, None]].all()


def test_packing_deals_equal_rows_apart(spark):
    rows = [(7, "a b c", "s")] * 300 + [(None, "d e", None), (8, None, "t"), (9, "w " * 700, "t")]
    df = spark.createDataFrame(rows, "doc_id long, text string, shard string")
    out = packing.pack_documents(df, (16, 64, 256), shard_docs=20).collect()
    assert len({r["bin"].split("-")[0] for r in out if r["doc_id"] == 7}) > 8 and sum(r["length"] for r in out) == 902 + 700
    assert [(r["piece"], r["word_from"], r["length"]) for r in sorted((r for r in out if r["doc_id"] == 9), key=lambda r: r["piece"])] == [(0, 0, 256), (1, 256, 256), (2, 512, 188)]


def test_packing_equals_a_plain_walk():
    """Best fit, the cost of opening, and shrinking, written out without search structures."""
    rng, caps, charge = random.Random(3), (16, 64, 256), 8.0
    for _ in range(20):
        sizes = sorted((rng.choice([1, 3, 5, 17, 40, 64, 120, 256]) for _ in range(rng.randrange(1, 60))), reverse=True)
        bins = []
        for at, size in enumerate(sizes):
            fit = [(b["cap"] - b["fill"] - size, i) for i, b in enumerate(bins) if b["cap"] - b["fill"] >= size]
            if fit:
                i = min(fit)[1]
            else:
                costs = []
                for c in (c for c in caps if c >= size):
                    room = c - size
                    for x in sizes[at + 1 :]:
                        room -= x if x <= room else 0
                    costs.append(((charge + c) / (c - room), c))
                least = min(x for x, _ in costs)
                bins.append({"cap": next(c for x, c in costs if x <= least + 1e-9), "fill": 0, "of": []})
                i = len(bins) - 1
            bins[i]["of"].append((at, bins[i]["fill"]))
            bins[i]["fill"] += size
        where, offsets, lengths = packing.pack(sizes, caps, charge)
        assert [(where[at], offsets[at]) for at in range(len(sizes))] == [next((i, o) for i, b in enumerate(bins) for a, o in b["of"] if a == at) for at in range(len(sizes))]
        assert lengths == [min(c for c in caps if c >= b["fill"]) for b in bins]


def test_held_out_accuracy(spark):
    """Rows that are not learned from, on the tables of the next size."""
    d, l = (spark.read.parquet(f"/root/testdata/sf0.01/{x}.parquet") for x in ("documents", "labels"))
    got = quality.score_quality(d, l).filter("held_out").join(l, "doc_id").select("score", "predicted", "quality").collect()
    good, bad = ([r["score"] for r in got if r["quality"] == y] for y in (1, 0))
    auc = sum((a > b) + (a == b) / 2 for a in good for b in bad) / (len(good) * len(bad))
    assert len(got) > 50 and auc > 0.95 and sum(r["predicted"] == r["quality"] for r in got) / len(got) > 0.93
    got = langid.identify(d).filter("held_out").join(d.select("doc_id", "lang"), "doc_id").filter("lang is not null").collect()
    assert len(got) > 100 and sum(r["lang_pred"] == r["lang"] for r in got) / len(got) > 0.98


def test_quality_fit_equals_a_direct_solve(spark):
    """The model summed over partitions against numpy on all rows at once."""
    rng = np.random.default_rng(6)
    x = rng.standard_normal((200, len(quality.STATS)))
    y = (x[:, 0] + x[:, 1] ** 2 > 0.5).astype(float)
    fold = (np.arange(200) % 4 != 0).astype(int)
    train = spark.createDataFrame([(a.tolist(), float(b), int(f)) for a, b, f in zip(x, y, fold, strict=True)], "x array<double>, y double, fold int").repartition(5)
    m = quality.fit(train, width=32)
    assert np.allclose(m.mean, x.mean(0)) and np.allclose(m.scale, x.std(0) + 1e-9)
    fit = fold == 1
    f, w = m.features(x[fit]), np.where(y[fit] == 1, 0.5 / y.sum(), 0.5 / (200 - y.sum())) * 200
    a, b = f.T @ (f * w[:, None]), (f * w[:, None]).T @ (2 * y[fit] - 1)
    assert np.allclose(m.weights, np.linalg.solve(a + 1e-2 * np.eye(33) * max(1.0, a[0, 0]) / 100, b))
    raw = m.features(x[~fit]) @ m.weights
    knots, levels = quality.isotonic(raw, y[~fit])
    assert np.allclose(m.score(x), np.interp(m.features(x) @ m.weights, knots, levels)) and (np.diff(levels) >= 0).all()


def test_language_counts_equal_a_direct_count(spark):
    rows = [("a", "abc abc"), ("b", "xyz"), ("a", "zzz é")]
    m = langid.fit(spark.createDataFrame(rows * 3, "lang string, text string").repartition(4), ["a", "b"])
    want = np.stack([sum(np.bincount(langid.grams(t), minlength=langid.SLOTS) for l, t in rows * 3 if l == x) for x in "ab"])
    plain = langid.Decoder(["a", "b"], want, langid.codewords(2))
    assert np.allclose(m.weights, plain.weights) and [m.decode(m.margins(t))[0] for _, t in rows] == [0, 1, 0]


EXTRA = "doc_id long, text string, lang string, source string, n_chars long, id long, h string, r string, t string, grp int, _id long, mix_id long, comp long"


@pytest.fixture(scope="module")
def odd_docs(spark):
    long = " ".join(f"w{i % 97}" for i in range(400))
    rows = [(1, long), (1, long), (1, long), (2, long + " z"), (None, long), (None, None), (3, None), (4, ""), (5, "a b c"), (5, "d e f"), (6, " ".join(f"v{i}" for i in range(60)))]
    return spark.createDataFrame([(i, t, None if n % 2 else "en", "s" if n % 3 else None, 1, 7, "h", "r", "t", 1, 2, 3, 4) for n, (i, t) in enumerate(rows)], EXTRA)


def test_odd_tables(spark, odd_docs):
    """Repeated and null ids, null columns, and extra columns named like those the operators use."""
    n = odd_docs.count()
    near = minhash_dedup.near_duplicates(odd_docs).collect()
    assert len(near) == n and {(r["doc_id"], r["component_id"], r["kept"]) for r in near} >= {(1, 1, True), (2, 1, False), (None, None, True), (5, 5, True)}
    cut_ = substring_dedup.substring_dedup(odd_docs)
    assert cut_.columns == odd_docs.columns and sorted(len((r["text"] or "").split()) for r in cut_.filter("doc_id is not null").collect()) == [0, 0, 1, 3, 3, 60, 400, 400, 400]
    assert len(substring_dedup.digest(odd_docs).collect()) == n
    labels = spark.createDataFrame([(1, 1, None), (6, 0, 1), (6, 0, 1), (None, 1, 0), (2, None, 0), (3, 7, 0)], "doc_id long, quality int, toxic int")
    assert all(0 <= r["score"] <= 1 for r in quality.score_quality(odd_docs, labels).collect()) and quality.score_quality(odd_docs, labels).count() == n
    assert quality.score_quality(odd_docs.limit(0), labels).count() == 0 and langid.identify(odd_docs.limit(0)).count() == 0
    assert langid.identify(odd_docs).count() == n
    taken = mixing.mix_sources(odd_docs, block_words=8).collect()
    assert len(taken) == n and all(r["taken"] <= 2 * r["size"] for r in taken)
    assert sum(r["length"] for r in packing.pack_documents(odd_docs).collect()) == sum(len((r["text"] or "").split()) for r in odd_docs.collect())


def test_odd_rows_through_the_pipeline(spark, odd_docs, sf):
    import corpus_pipeline as p

    kept = p.near_dedup_stage(spark, odd_docs, sf)
    assert kept.columns == odd_docs.columns
    assert sorted(((r["doc_id"] or -1, len((r["text"] or "").split())) for r in kept.collect())) == [(-1, 0), (-1, 400), (1, 400), (3, 0), (4, 0), (5, 3), (5, 3), (6, 60)]
    mixed = p.mixing_stage(spark, odd_docs, sf)
    taken = mixing.mix_sources(odd_docs).collect()
    assert mixed.columns == odd_docs.columns and sum(len(r["text"].split()) for r in mixed.collect()) == sum(r["taken"] for r in taken)
    assert p.quality_stage(spark, odd_docs, sf).columns == odd_docs.columns
    for name, stage in (p.STAGES[0], *p.STAGES[2:]):
        assert stage(spark, odd_docs.limit(0), sf).count() == 0, name


def test_html_repeated_rows_and_names(spark):
    p = spark.createDataFrame([(1, "http://h/x", "<article><p>a</p></article>", "s", 3), (1, "http://h/x", "<article><p>a</p></article>", None, 4), (None, "http://h/x", None, "s", 4)], "page_id long, url string, html string, host string, stream long")
    assert sorted((r["page_id"] or 0, r["text"]) for r in html_extract.extract_main_text(p).collect()) == [(0, ""), (1, "a"), (1, "a")]
    assert html_extract.extract_main_text(p.limit(0)).count() == 0


def test_chat_empty_and_names(spark):
    c = spark.createDataFrame([(1, 0, "user", "x", "y"), (1, 0, "user", "x", "z")], "conv_id long, turn long, role string, text string, t string")
    got = chat_format.read_back(chat_format.format_chat(c)).collect()
    assert [(r["n_turns"], r["loss_chars"]) for r in got] == [(2, 0)]
    assert chat_format.read_back(chat_format.format_chat(c.limit(0))).count() == 0


def test_wrapper_automaton_equals_a_pattern():
    rng = random.Random(8)
    sign = lambda x: f"<{html_extract.json.dumps(x)}>"
    accepted = 0
    for _ in range(3000):
        wrapper = [[rng.choice("abc") if rng.random() < 0.7 else ["+", rng.choices("abc", k=rng.randint(1, 3))], rng.random() < 0.5] for _ in range(rng.randint(0, 7))]
        items = []
        for x, optional in wrapper:
            if not optional or rng.random() < 0.5:
                items += x[1] if isinstance(x, list) and rng.random() < 0.5 else [x]
        if items and rng.random() < 0.3:
            items.pop(rng.randrange(len(items)))
        one = lambda x: re.escape(sign(x)) + ("|" + re.escape("".join(map(sign, x[1]))) if isinstance(x, list) else "")
        m = re.fullmatch("".join(f"({one(x)}){'?' if optional else ''}" for x, optional in wrapper), "".join(map(sign, items)))
        places = html_extract.Parser(wrapper).places(items)
        assert (m is None) == (places is None)
        if m:
            accepted += 1
            assert [sum(p == k for p in places) for k in range(len(wrapper))] == [(m[k + 1] or "").count("<") for k in range(len(wrapper))]
    assert accepted > 1000


def test_many_optionals_and_long_wrappers_end():
    for n in (60, 3000):
        wrapper = [["a", True]] * n + [["b", False]]
        assert html_extract.Parser(wrapper).places(["a"] * (n - 1) + ["c"]) is None
        assert html_extract.Parser(wrapper).places(["a"] * (n - 1) + ["b"]) == [*range(n - 1), n]


def test_long_groups_fold():
    card = [f"{i}" for i in range(21)]
    assert html_extract.fold(["x", *card * 3, "y"]) == ["x", ["+", card], "y"]
    assert html_extract.fold_spans(card * 40) == [(["+", card], 0, 840)]
    assert html_extract.fold([]) == []


def test_wrappers_of_a_hot_host_merge_in_rounds(spark):
    rng = random.Random(3)
    pages = ["<body>" + "".join(f"<{t}>x{i}</{t}>" for t in rng.choices(["p", "h2", "li", "div"], k=rng.randint(0, 5))) + "</body>" for i in range(60)]
    table = spark.createDataFrame([(f"http://h{i % 3 and 1}/{i}", x) for i, x in enumerate(pages)], "url string, html string")
    found = {r["host"]: html_extract.json.loads(r["stream"]) for r in html_extract.infer_wrappers(table, each=3).collect()}
    assert set(found) == {"h0", "h1"}
    for i, x in enumerate(pages):
        assert html_extract.positions(found[f"h{i % 3 and 1}"], html_extract.fold(html_extract.skeleton(x)))[0]
