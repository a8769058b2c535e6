"""Main text of web pages by wrappers inferred per host.

A page becomes a stream of structural tokens: opening tags with their classes, closing tags
and text slots. Runs of equal groups fold into repeated groups. The distinct folded streams
of a host are aligned one after another; what only some of them have becomes optional. The
result is a union-free regular expression over tokens, the host's wrapper. Pages are parsed
with it, so that every text falls into one of its slots, and the texts of a slot are compared
over the host: a slot of one and the same text, on pages that otherwise differ, is template,
any other holds data. Marks of elements (article, nav, class words) are hints: a data slot is
main text if the hints of most of its pages say so, and where they leave a host nothing, all
its data slots outside nav, footer and such elements are. A slot that too few differing pages
have shown is decided by hints alone, and so is a text that the wrapper has no place for.

Defined results: a null or empty html has an empty text; a null url belongs to the host "";
rows that repeat an id are extracted each; extra columns are ignored; an empty table gives
an empty result. Within the main text only template goes.
"""

from __future__ import annotations

import functools
import hashlib
import html as entities
import json
import math
import re
from collections.abc import Iterator
from difflib import SequenceMatcher

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.llm.common import cut, release

TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)"
    r"|<(?P<raw>script|style|noscript|template|textarea|iframe|svg|title|select|object)\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*+>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*)(?P<attrs>(?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>|<[!?/][^>]*>|(?P<text>[^<]+|<)",
    re.S | re.I,
)
ATTR = re.compile(r"""\b(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)

#: Element names by what they do to the text.
BLOCKS = frozenset("address article aside blockquote body br caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
LEAVES = frozenset("p li dt dd tr td th option h1 h2 h3 h4 h5 h6".split())
AWAY = frozenset("nav header footer aside form menu dialog head button label".split())
#: Words of class, id or role that mark what is not main text.
AWAY_WORDS = frozenset("ad ads advert advertisement adverts banner breadcrumb breadcrumbs comment comments complementary consent contentinfo cookie cookies disqus footer header masthead menu nav navbar navigation newsletter notice notices popup promo promoted promotion related reply replies respond share sharing sidebar signup social sponsor sponsored subscribe toolbar widget".split())
ROOTS = ("article", "main")


def tokens(page: str) -> Iterator[tuple[str, str, str]]:
    """(kind, name, rest): open and close tags with their marks, and texts."""
    for m in TOKEN.finditer(page):
        if m["text"] is not None:
            yield "text", "", m["text"]
        elif m["tag"]:
            name = m["tag"].lower()
            if m["end"]:
                yield "close", name, ""
            else:
                marks = " ".join(sorted({w for a in ATTR.finditer(m["attrs"] or "") for w in re.split(r"[\s_:-]+", (a[2] or a[3] or a[4] or "").lower()) if w}))
                yield "open", name, marks


class Walk:
    """The open block elements of a token stream, and whether they are main text."""

    def __init__(self, root: str):
        self.root, self.stack = root, []

    def open(self, name: str, marks: str) -> None:
        if name not in BLOCKS or name in VOID:
            return
        if name in LEAVES:  # a paragraph or cell ends the one before
            while self.stack and self.stack[-1][0] in LEAVES and (self.stack[-1][0] == name or self.stack[-1][0] == "p"):
                self.stack.pop()
        kept = set(marks.split())
        away = name in AWAY or bool(kept & AWAY_WORDS and name not in ROOTS and name not in ("body", "html")) or bool(name == "article" and kept & {"comment", "reply"})
        inside = name == self.root or (self.root == "main" and "main" in kept)
        self.stack.append((name, away, inside))

    def close(self, name: str) -> None:
        for i in range(len(self.stack) - 1, -1, -1):
            if self.stack[i][0] == name:
                del self.stack[i:]
                return

    def main(self) -> bool:
        at = [i for i, s in enumerate(self.stack) if s[2]]
        if self.root != "body" and not at:
            return False
        start = at[0] if at and self.root != "body" else 0
        # a header in an article holds its title; around it, as everywhere, it is furniture
        return not any(away and not (name == "header" and i > start and self.root == "article") for i, (name, away, _) in enumerate(self.stack) if i >= start) and not any(
            away for name, away, _ in self.stack[:start]
        )


def skeleton(page: str | list) -> list[str]:
    out: list[str] = []
    for kind, name, rest in tokens(page) if isinstance(page, str) else page:
        if kind == "text":
            if rest.strip() and (not out or out[-1] != "#"):
                out.append("#")
        elif name in BLOCKS:
            out.append(f"{'/' if kind == 'close' else ''}{name}{'.' + rest if rest else ''}")
    return out


def _codes(items: list[tuple]) -> np.ndarray:
    """Equal numbers for equal items."""
    ids: dict = {}
    return np.array([ids.setdefault(x if isinstance(x, str) else json.dumps(x), len(ids)) for x, _, _ in items], np.int64)


def _periods(codes: np.ndarray, above: int) -> np.ndarray:
    """Sizes of groups to look for: small ones, and all distances of an item to its next occurrence."""
    order = np.argsort(codes, kind="stable")
    gaps = np.diff(order)[np.diff(codes[order]) == 0]
    sizes = np.unique(np.concatenate((np.arange(1, 9), gaps)))
    return sizes[(sizes > above) & (2 * sizes <= len(codes))]


def _twice(codes: np.ndarray, size: int) -> bool:
    """Whether a group of this size stands twice in a row anywhere."""
    off = np.flatnonzero(np.concatenate(([True], codes[:-size] != codes[size:], [True])))
    return bool((np.diff(off) > size).any())


def fold_spans(items: list) -> list[tuple]:
    """(item, from, to): neighbouring equal groups become one repeated group, short groups first.

    Groups of up to eight items are all found, longer ones if one of their items stands in them once.
    """
    items = [(x, i, i + 1) for i, x in enumerate(items)]
    codes = _codes(items)
    todo = _periods(codes, 0).tolist()
    while todo:
        size = todo.pop(0)
        if not _twice(codes, size):
            continue
        names = [x for x, _, _ in items]
        out, i = [], 0
        while i < len(items):
            j = i + size
            if j < len(items) and codes[i] == codes[j] and (group := names[i:j]) != ["#"]:
                while names[j : j + size] == group:
                    j += size
            if j > i + size:
                out.append((["+", group], items[i][1], items[j - 1][2]))
                i = j
            else:
                out.append(items[i])
                i += 1
        if len(out) < len(items):
            items, codes = out, _codes(out)
            todo = _periods(codes, size).tolist()
    # one occurrence of a group beside its repetition belongs to it
    sizes, out = sorted({len(x[1]) for x, _, _ in items if isinstance(x, list)}), []
    for x in items:
        out.append(x)
        for size in sizes:
            if len(out) > size and isinstance(out[-1 - size][0], list) and len(out[-1 - size][0][1]) == size and [y for y, _, _ in out[-size:]] == out[-1 - size][0][1]:
                out[-1 - size] = (*out[-1 - size][:2], out[-1][2])
                del out[-size:]
                break
    return out


def fold(items: list) -> list:
    return [x for x, _, _ in fold_spans(items)]


Wrapper = list  # of [item, optional]


def align(a: Wrapper, b: Wrapper) -> Wrapper:
    """The least wrapper here that accepts what either accepts: mismatches become repeated or optional."""
    names = lambda w: [json.dumps(x) for x, _ in w]
    out: Wrapper = []
    for op, i, j, k, m in SequenceMatcher(None, names(a), names(b), autojunk=False).get_opcodes():
        if op == "equal":
            out += [[x, bool(p or q)] for (x, p), (_, q) in zip(a[i:j], b[k:m], strict=True)]
            continue
        left, right = a[i:j], b[k:m]
        for mine, other in ((left, right), (right, left)):  # a group that one side repeats and the other has once
            if len(mine) == 1 and isinstance(mine[0][0], list) and [x for x, _ in other] == mine[0][0][1]:
                out.append([mine[0][0], bool(mine[0][1] or any(p for _, p in other))])
                break
        else:
            out += [[x, True] for x, _ in left] + [[x, True] for x, _ in right]
    return out


def infer(streams: list[str]) -> Wrapper:
    """Wrapper of folded streams, or of wrappers, given as JSON."""
    out: Wrapper | None = None
    for s in streams:
        w = [x if isinstance(x, list) and len(x) == 2 and isinstance(x[1], bool) else [x, False] for x in json.loads(s)]
        out = w if out is None else out if accepts(out, w) else align(out, w)
    return out or []


class Parser:
    """A wrapper as an automaton over items; a set of its places is the bits of one integer, so optionals never backtrack."""

    def __init__(self, wrapper: Wrapper):
        self.size = len(wrapper)
        self.single: dict[str, int] = {}
        self.groups: dict[tuple[str, ...], int] = {}
        skip = 0
        for k, (x, optional) in enumerate(wrapper):
            self.single[json.dumps(x)] = self.single.get(json.dumps(x), 0) | 1 << k
            if isinstance(x, list):  # `a+` takes one `a` too
                once = tuple(map(json.dumps, x[1]))
                self.groups[once] = self.groups.get(once, 0) | 1 << k
            skip |= bool(optional) << k
        self.lengths = sorted({len(g) for g in self.groups})
        self.skips, reach = [], 1  # (r, the places from which r items on can be left out)
        while skip:
            self.skips.append((reach, skip))
            skip &= skip >> reach
            reach *= 2

    def closed(self, places: int) -> int:
        """The places, and those from which optional items lead to them."""
        for reach, skip in self.skips:
            places |= (places >> reach) & skip
        return places

    def back(self, names: list[str], i: int, after: dict[int, int]) -> int:
        """The places from which the items from i on are accepted, by those of later items."""
        places = (after[i + 1] >> 1) & self.single.get(names[i], 0)
        for n in self.lengths:
            if i + n <= len(names) and (group := self.groups.get(tuple(names[i : i + n]))):
                places |= (after[i + n] >> 1) & group
        return self.closed(places)

    def places(self, items: list) -> list[int] | None:
        """The place of each item, the first that accepts the rest; null if the wrapper does not accept the items.

        Every so many sets of places are kept and those between are found again, so memory is
        the root of the number of items times the length of the wrapper, in bits.
        """
        names, window = [json.dumps(x) for x in items], max(self.lengths, default=1)
        n, step = len(names), max(window, math.isqrt(len(names)) + 1)
        after = {n: self.closed(1 << self.size)}
        kept = {n: dict(after)}
        for i in range(n - 1, -1, -1):
            after[i] = self.back(names, i, after)
            after.pop(i + window, None)
            if i % step == 0:
                kept[i] = dict(after)
        if not (after[0] if n else after[n]) & 1:
            return None
        out: list[int] = []
        k = i = 0
        for lo in range(0, n, step):
            known = dict(kept[min(lo + step, n)])
            for j in range(min(lo + step, n) - 1, lo - 1, -1):
                known[j] = self.back(names, j, known)
            while i < min(lo + step, n):
                for m in (1, *self.lengths):
                    takes = self.single.get(names[i], 0) if m == 1 else 0
                    takes |= self.groups.get(tuple(names[i : i + m]), 0)
                    if takes >> k & 1 and known.get(i + m, 0) >> k + 1 & 1:
                        out += [k] * m
                        i += m
                        break
                k += 1
        return out


def positions(wrapper: Wrapper, items: list, parser: Parser | None = None) -> tuple[bool, list[int | None]]:
    """Whether the wrapper accepts the items, and the place in it of each; of items it does not accept, those that align."""
    if [x for x, _ in wrapper] == items:
        return True, list(range(len(items)))
    if (found := (parser or Parser(wrapper)).places(items)) is not None:
        return True, found
    places: list[int | None] = [None] * len(items)
    mine = [json.dumps(x) for x in items]
    for i, k, n in SequenceMatcher(None, [json.dumps(x) for x, _ in wrapper], mine, autojunk=False).get_matching_blocks():
        places[k : k + n] = range(i, i + n)
    for k, (x, _) in enumerate(wrapper):  # one occurrence of what the wrapper repeats
        if isinstance(x, list) and k not in places:
            for at in range(len(items) - len(x[1]) + 1):
                if items[at : at + len(x[1])] == x[1] and set(places[at : at + len(x[1])]) == {None}:
                    places[at : at + len(x[1])] = [k] * len(x[1])
                    break
    return False, places


def accepts(wrapper: Wrapper, stream: Wrapper) -> bool:
    """Whether the wrapper, as a regular expression over items, matches a stream; `a+` takes one `a` too."""
    return positions(wrapper, [x for x, _ in stream])[0]


def slots(wrapper: Wrapper, page: tuple[str, ...], parser: Parser | None = None) -> list[tuple[int, str] | None]:
    """The slot of each text of a skeleton: the item's place in the wrapper and the token before the text."""
    spans = fold_spans(list(page))
    places = positions(wrapper, [x for x, _, _ in spans], parser)[1]
    return [None if k is None else (k, page[i - 1] if i > lo else "") for k, (_, lo, hi) in zip(places, spans, strict=True) for i in range(lo, hi) if page[i] == "#"]


def _flat(item) -> Iterator[str]:
    if isinstance(item, list):
        for x in item[1]:
            yield from _flat(x)
    else:
        yield item


def root_of(wrapper: Wrapper) -> str:
    """Where the main text of pages under this wrapper lies: the first root with a text slot in it."""
    for root in ROOTS:
        walk = Walk(root)
        for token in (t for x, _ in wrapper for t in _flat(x)):
            name, _, marks = token.lstrip("/").partition(".")
            if token == "#":
                if walk.main():
                    return root
            elif token[0] == "/":
                walk.close(name)
            else:
                walk.open(name, marks)
    return "body"


def main_text(page: str | list | None, root: str | None = None, taken: list[bool | None] | None = None) -> str:
    """Blocks of main text, joined by line feeds; taken says which text slots of the page are, where it is not null."""
    marked = list(tokens(page or "")) if not isinstance(page, list) else page
    root = root or root_of([[x, False] for x in skeleton(marked)])
    walk, block, blocks, at, within = Walk(root), [], [], -1, False

    def flush() -> None:
        if text := " ".join("".join(block).split()):
            blocks.append(text)
        block.clear()

    for kind, name, rest in marked:
        if kind == "text":
            if not within and rest.strip():
                at, within = at + 1, True
            said = taken[at] if taken and within else None
            if walk.main() if said is None else said:
                block.append(entities.unescape(rest))
        elif name in BLOCKS:
            flush()
            within = False
            walk.open(name, rest) if kind == "open" else walk.close(name)
    flush()
    return "\n".join(blocks)


def hints(marked: list, root: str) -> list[tuple[str, bool, bool]]:
    """(text, main, open) of each text slot of a page: whether its elements hint at main text, and whether none is of those that never are."""
    walk, out, within = Walk(root), [], False
    for kind, name, rest in marked:
        if kind == "text":
            if within:
                out[-1][0].append(rest)
            elif rest.strip():
                out.append(([rest], walk.main(), not any(x in AWAY for x, _, _ in walk.stack)))
                within = True
        elif name in BLOCKS:
            within = False
            walk.open(name, rest) if kind == "open" else walk.close(name)
    return [(" ".join("".join(x).split()), a, b) for x, a, b in out]


def _streams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        seen = {(host, json.dumps(fold(skeleton(page or "")))) for host, page in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)}
        rows = sorted(seen)
        yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.string())], names=["host", "stream"])


def _merge(frame: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"host": frame["host"].iloc[:1], "stream": [json.dumps(infer(sorted(frame["stream"], key=lambda s: (len(s), s))))]})


def infer_wrappers(pages: DataFrame, url: str = "url", html: str = "html", each: int = 32) -> DataFrame:
    """(host, stream): a wrapper per host, merged in rounds of `each` streams a group, so that no task has all streams of a hot host."""
    host = F.lower(F.coalesce(F.regexp_extract(F.coalesce(F.col(url), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1), F.lit("")))
    streams = cut(pages.select(host.alias("host"), F.col(html).alias("html")).mapInArrow(_streams, "host string, stream string").distinct(), "streams")
    while True:
        arms = cut(streams.groupBy("host").agg(F.ceil(F.count("*") / F.lit(each)).alias("arms")), "arms")
        last = (arms.agg(F.max("arms")).first()[0] or 0) <= 1
        dealt = streams.join(arms, "host").withColumn("arm", F.pmod(F.xxhash64("stream"), F.col("arms")))
        merged = cut(dealt.groupBy("host", "arm").applyInPandas(_merge, "host string, stream string"), "wrappers")
        release(streams, arms)
        streams = merged
        if last:
            return streams


def _number(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode(errors="replace"), digest_size=8).digest(), "big", signed=True)


def _caches():
    """Parsing by wrappers given as JSON, remembered within a task."""

    @functools.lru_cache(maxsize=256)
    def machine(stream: str) -> tuple[Wrapper, Parser]:
        wrapper = json.loads(stream)
        return wrapper, Parser(wrapper)

    @functools.lru_cache(maxsize=4096)
    def placed(stream: str, page: tuple[str, ...]) -> list[tuple[int, str] | None]:
        return slots(machine(stream)[0], page, machine(stream)[1])

    return placed


SLOTS = "host string, place long, before string, lo long, hi long, whole_lo long, whole_hi long, seen long, pages long, main long, open long"


def _slots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """What the pages of a batch say of each slot. `seen` has a bit for the hash of a page's hinted text: as many differ at least."""
    placed = _caches()
    for batch in batches:
        found: dict[tuple, list[int]] = {}
        for host, page, stream in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            marked = list(tokens(page or ""))
            shape = skeleton(marked)
            told = hints(marked, root_of([[x, False] for x in shape]))
            bit = 1 << (_number("\n".join(t for t, main, _ in told if main)) & 63)
            bit -= (bit >> 63) << 64
            ats = placed(stream, tuple(shape))
            whole: dict[int, list[str]] = {}
            for at, (text, _, _) in zip(ats, told, strict=True):
                if at:
                    whole.setdefault(at[0], []).append(text)
            sums = {k: _number("\n".join(v)) for k, v in whole.items()}
            for at, (text, main, free) in zip(ats, told, strict=True):
                if at:
                    n, w = _number(text), sums[at[0]]
                    f = found.setdefault((host, *at), [n, n, w, w, 0, 0, 0, 0])
                    f[:] = [min(f[0], n), max(f[1], n), min(f[2], w), max(f[3], w), f[4] | bit, f[5] + 1, f[6] + main, f[7] + free]
        names = [x.split()[0] for x in SLOTS.split(", ")]
        rows = [(*k, *v) for k, v in found.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.string() if x in ("host", "before") else pa.int64()) for i, x in enumerate(names)], names=names)


def choose_slots(parsed: DataFrame, least: int = 3) -> DataFrame:
    """(host, place, before, template, chosen) of every slot, from (host, html, stream); `least` differing pages tell template from data."""
    said = parsed.filter("stream is not null").select("host", "html", "stream").mapInArrow(_slots, SLOTS).groupBy("host", "place", "before")
    said = said.agg(
        *[F.min(c).alias(c) for c in ("lo", "whole_lo")], *[F.max(c).alias(c) for c in ("hi", "whole_hi")],
        F.bit_count(F.bit_or("seen")).alias("differing"), *[F.sum(c).alias(c) for c in ("pages", "main", "open")],
    )
    said = cut(said, "slot-sums").withColumn("template", (F.col("differing") >= least) & ((F.col("lo") == F.col("hi")) | (F.col("whole_lo") == F.col("whole_hi"))))
    said = said.withColumn("hinted", ~F.col("template") & (2 * F.col("main") >= F.col("pages")))
    hosts = said.groupBy("host").agg(F.max("hinted").alias("any_hinted"))
    # where hints leave nothing: pages without hinted text do not differ in it, so the texts themselves must
    data = ~F.col("any_hinted") & (F.col("lo") != F.col("hi")) & (F.col("pages") >= least) & (2 * F.col("open") >= F.col("pages"))
    return said.join(hosts, "host").select("host", "place", "before", "template", (F.col("hinted") | data).alias("chosen"))


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    placed = _caches()
    for batch in batches:
        texts = []
        for page, stream, chosen in zip(*(batch.column(i).to_pylist() for i in (2, 3, 4)), strict=True):
            marked = list(tokens(page or ""))
            known = set(chosen or ())
            ats = placed(stream, tuple(skeleton(marked))) if stream is not None else []
            texts.append(main_text(marked, None, [None if at is None else f"{at[0]} {at[1]}" in known for at in ats]))
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(1), pa.array(texts, pa.string())], names=["page_id", "url", "text"])


def extract_main_text(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html", broadcast_bytes: int = 4 << 20) -> DataFrame:
    """page_id, url, text, n_chars per row of pages. Wrappers are broadcast only if all of them are small."""
    wrappers = infer_wrappers(pages, url, html)
    volume = wrappers.agg(F.sum(F.length("stream") + F.length("host"))).first()[0] or 0
    small = (lambda df: F.broadcast(df)) if volume <= broadcast_bytes else (lambda df: df)
    host = F.lower(F.coalesce(F.regexp_extract(F.coalesce(F.col(url), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1), F.lit("")))
    base = pages.select(F.col(page_id).alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html"), host.alias("host"))
    slot = F.concat_ws(" ", "place", "before")
    chosen = choose_slots(base.join(small(wrappers), "host")).filter("chosen").groupBy("host").agg(F.collect_list(slot).alias("chosen"))
    side = small(cut(wrappers.join(chosen, "host", "left"), "slots"))
    out = base.join(side, "host", "left").select("page_id", "url", "html", "stream", "chosen").mapInArrow(_extract, "page_id long, url string, text string")
    return cut(out, "main-text").withColumn("n_chars", F.length("text").cast("long"))


#: For pages with one article of paragraphs, as the given tables have them.
ORACLE = r"""
WITH a AS (SELECT page_id, url, regexp_extract(coalesce(html, ''), '(?s)<article[^>]*>(.*)</article>', 1) AS h FROM pages),
b AS (SELECT page_id, url, string_split(regexp_replace(regexp_replace(h, '</?(p|h1|h2|h3|li|ul|div|br)\b[^>]*>', chr(1), 'gi'), '<[^>]*>', '', 'g'), chr(1)) AS parts FROM a),
c AS (SELECT page_id, url, list_transform(parts, lambda x: trim(regexp_replace(replace(replace(replace(replace(regexp_replace(x, '&amp;?', chr(2), 'g'), '&quot;', '"'), '&lt;', '<'), '&gt;', '>'), chr(2), '&'), '\s+', ' ', 'g'))) AS parts FROM b),
d AS (SELECT page_id, url, array_to_string(list_filter(parts, lambda x: x <> ''), chr(10)) AS text FROM c)
SELECT page_id, url, text, CAST(length(text) AS BIGINT) AS n_chars FROM d"""
