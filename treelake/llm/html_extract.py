"""Main-text extraction with a suffix array over the pages of each host.

A page's markup is cut into blocks. A block lies in the article (article or main), in a
part named as something else (menus, headers, footers, sidebars, notices, adverts, forms,
comments; by tag, role, class or id), or in neither. A page's region is its article's
blocks or, where no article has text, its blocks in neither part.

The token streams of a host's regions are laid end to end; a suffix array over them,
sorted by the first RUN tokens through prefix doubling, brings equal runs together and
gives the number of pages that each run stands on. A run on more than half of the host's
pages (and on MAIN_PAGES or OPEN_PAGES at least) is boilerplate; one on fewer pages is a
copy and stays. Boilerplate is cut out of the region's blocks, inside articles too, and
the unique runs stay. A page that would lose most of its region (KEPT_MAIN, KEPT_OPEN) has
nothing of its own: it is a copy of another page and keeps its text.

No task holds a host. A run on most of a host's pages stands on at least half of the
pages of some group, however the pages are dealt to groups; so every task lays the pages
it reads in suffix arrays, chunk by chunk, and hands on the runs on half of a host's pages
there: candidates. Pages of hosts with under SMALL_GROUP pages in a chunk go on as keys of
their runs and meet in groups by host (salted where the host is large). The candidates are
then counted over all pages, and a last pass cuts. Only candidates travel: pages are never
shuffled. Candidates are broadcast up to MAX_KEYS, and joined by host beyond.

Results: one row for each row. A null html is empty and gives an empty text; pages with a
null url, or one without ``://``, share the empty host. An unclosed comment, script or
style reaches to the end. Repeated rows are pages of their own. An empty table gives an
empty result.
"""

from __future__ import annotations

import html as html_module
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_staged, mix64, stage, tidy
from .minhash import word_hashes
from .url_filter import split_url

#: Tokens of the shortest run that counts as repeated.
RUN = 8
#: Least number of pages of a host that boilerplate stands on: within articles, and outside.
MAIN_PAGES = 4
OPEN_PAGES = 2
#: Share of a region that is boilerplate from which on the page is a copy and keeps all of it.
KEPT_MAIN = 0.5
KEPT_OPEN = 0.9
#: Bytes of markup whose tokens are in memory at once (one longer page is a chunk of its own).
CHUNK_BYTES = 8 << 20
#: Pages of a host in a chunk from which on they are a group there.
SMALL_GROUP = 4
#: Pages of a host, about, whose keys meet in one group.
GROUP_PAGES = 256
#: Groups that the candidates of one host are spread over.
SPREAD = 4096
#: Candidate runs (8 bytes each) that are sent to all tasks, and hosts whose sizes are.
MAX_KEYS = 1 << 20
MAX_BROADCAST = 100_000

RAW = {"script", "style", "template", "noscript", "iframe", "object", "svg", "canvas", "math", "audio", "video"}
#: Parts within a line that are left out up to their end tag, without ending the block.
CONTROL = {"button", "select", "textarea", "datalist", "label", "title"}
DROP = {"nav", "header", "footer", "aside", "form", "head", "dialog", "menu"}
MAIN = {"article", "main"}
VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr", "param"}
BLOCK = {
    "address", "article", "aside", "blockquote", "body", "caption", "center", "dd", "details", "dialog", "div", "dl", "dt", "fieldset", "figcaption", "figure", "footer", "form",
    "h1", "h2", "h3", "h4", "h5", "h6", "header", "hgroup", "hr", "html", "li", "main", "menu", "nav", "ol", "option", "p", "pre", "section", "summary", "table", "tbody", "td", "tfoot", "th", "thead", "title", "tr", "ul",
}
#: Words of class, id or role that name a part which is not the article.
NAMED = set(
    """ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner menu nav navbar navigation breadcrumb breadcrumbs
    sidebar widget footer header masthead contentinfo complementary cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe
    subscription signup login share sharing social related recommended pagination pager toolbar search comment comments disqus respond replies copyright legal disclaimer""".split()
)
ROOTS = MAIN | {"body", "html"}
_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^"'>]|"[^"]*"|'[^']*')*)>""", re.S)
_NAMES = re.compile(r"""(?:^|\s)(class|id|role|hidden)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?(?=\s|/|$)""", re.I)
_WORD = re.compile("[a-z]+")


def _is_named(attributes: str) -> bool:
    for m in _NAMES.finditer(attributes):
        if m[1].lower() == "hidden":
            return True
        value = re.sub("([a-z])([A-Z])", r"\1 \2", m[2] or m[3] or m[4] or "").lower()
        if not NAMED.isdisjoint(_WORD.findall(value)):
            return True
    return False


def blocks_of(page: str) -> list[tuple[str, str]]:
    """(part, text) of every block in page order; part is main, other or open. What a named part within a line holds is left out."""
    out: list[tuple[str, str]] = []
    piece: list[str] = []
    stack: list[tuple[str, str]] = []  # open containers, each with its part
    opened: Counter[str] = Counter()
    part, hidden = "open", -1  # hidden: place of an open named part within a line

    def flush() -> None:
        if piece and hidden < 0:
            text = " ".join(html_module.unescape("".join(piece)).split())
            if text:
                out.append((part, text))
            piece.clear()

    def shut(i: int) -> None:
        """Close what is open from the i-th container on; the end of a named part within a line ends no block."""
        nonlocal part, hidden
        whole = i != hidden
        if 0 <= i <= hidden:
            part, hidden = stack[hidden - 1][1] if hidden else "open", -1
        if whole:
            flush()
        opened.subtract(t for t, _ in stack[i:])
        del stack[i:]
        part = stack[-1][1] if stack else "open"

    at, end = 0, len(page)
    for m in _TAG.finditer(page):
        if m.start() < at:
            continue
        if m.start() > at and hidden < 0:
            piece.append(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        tag = m[2].lower()
        if tag == "br":
            if hidden < 0:
                piece.append(" ")
            continue
        if (tag in RAW or tag in CONTROL) and not m[1]:
            close = re.compile(rf"</{re.escape(tag)}\b[^>]*>", re.I).search(page, at)
            at = close.end() if close else end if tag in RAW else at
            continue
        wide = tag in BLOCK or tag in DROP
        if not m[1] and wide or tag == "p":
            flush()
        if m[1]:
            i = len(stack) - 1 if opened[tag] > 0 else -1
            while i >= 0 and stack[i][0] != tag:
                # a stray close does not leave the article, nor does one within a line close a block
                stray = stack[i][0] in ROOTS and tag not in ROOTS or not wide and stack[i][0] in BLOCK
                i = -1 if stray else i - 1
            if i >= 0:
                shut(i)
            continue
        if tag in VOID or m[3].endswith("/") and tag not in BLOCK:
            continue
        if tag in BLOCK and opened["p"] + opened["li"] > 0:
            i = len(stack) - 1
            while i > 0 and stack[i][0] not in BLOCK and stack[i][0] not in DROP:
                i -= 1
            if stack[i][0] in ("p", "li") and (tag == "p" or stack[i][0] == tag):
                shut(i)
        named = tag not in MAIN and tag not in ("html", "body") and bool(m[3]) and _is_named(m[3])
        inner = "other" if part == "other" or tag in DROP or named else "main" if tag in MAIN else part
        if wide or named or part == "other":
            if named and not wide and part != "other":
                hidden = len(stack)
            elif inner != part:
                flush()
            stack.append((tag, inner))
            opened[tag] += 1
            part = inner
    if at < end and hidden < 0:
        piece.append(page[at:])
    if hidden >= 0:
        shut(hidden)
    flush()
    return out


class HostSuffixArray:
    """Suffixes of the token streams of several pages, sorted by their first RUN tokens."""

    def __init__(self, tokens: np.ndarray, page: np.ndarray) -> None:
        n = len(tokens)
        self.page = page
        last = np.searchsorted(page, page, side="right")
        rank = np.unique(tokens, return_inverse=True)[1].astype(np.int64) + 1
        order, reach = np.argsort(rank, kind="stable"), 1
        while reach < RUN and n:
            ahead = np.arange(n) + reach
            next_rank = np.where(ahead < last, rank[np.minimum(ahead, n - 1)], 0)
            key = rank * (int(rank.max()) + 1) + next_rank
            order = np.argsort(key, kind="stable")
            fresh = np.concatenate([[True], key[order[1:]] != key[order[:-1]]])
            rank = np.empty(n, np.int64)
            rank[order] = np.cumsum(fresh)
            reach *= 2
        self.order, self.rank, self.whole = order, rank, np.arange(n) + RUN <= last

    def runs(self) -> tuple[np.ndarray, np.ndarray]:
        """Where each distinct run of RUN tokens first begins, and the number of pages it stands on."""
        order = self.order[self.whole[self.order]]
        if not len(order):
            return order, order
        new_run = np.diff(self.rank[order], prepend=-1) != 0
        heads = np.flatnonzero(new_run)
        return order[heads], np.add.reduceat((new_run | (np.diff(self.page[order], prepend=-1) != 0)).astype(np.int64), heads)


def _spread(starts: np.ndarray, n: int) -> np.ndarray:
    """Whether each of n tokens lies in one of the runs of RUN tokens that begin at starts."""
    change = np.zeros(n + 1, np.int64)
    np.add.at(change, starts, 1)
    np.add.at(change, starts + RUN, -1)
    return np.cumsum(change[:-1]) > 0


def _unique(text: str, covered: np.ndarray) -> str:
    """A block's text without its repeated runs: those of RUN tokens or more within it, or all of it.

    Shorter ones at a block's ends belong to a run that began or goes on in another block, and stay.
    """
    if covered.all():
        return "" if len(covered) else text
    words = text.split(" ")
    edges = np.flatnonzero(np.diff(np.concatenate([[False], covered, [False]]).astype(np.int8)))
    for a, b in zip(edges[-2::-2], edges[::-2], strict=True):
        if b - a >= RUN:
            del words[a:b]
    return " ".join(words)


def region_of(page: str | None) -> tuple[bool, list[str]]:
    """Whether a page has an article with text, and the blocks of its region."""
    blocks = blocks_of(page) if page else []
    main = [t for part, t in blocks if part == "main"]
    return bool(main), main or [t for part, t in blocks if part == "open"]


class Regions:
    """Regions of some pages: tokens end to end (hashed with the host's seed), the page of each and where each block's begin."""

    def __init__(self, pages: list[str | None], seeds: np.ndarray) -> None:
        parsed = [region_of(p) for p in pages]
        self.main = np.array([m for m, _ in parsed], bool)
        self.blocks = [b for _, b in parsed]
        texts = [t.encode("utf-8", "replace") for b in self.blocks for t in b]
        owner = np.repeat(np.arange(len(pages)), [len(b) for b in self.blocks])
        at = np.cumsum([0, *map(len, texts)]).astype(np.int64)
        words, self.cut = word_hashes(np.frombuffer(b"".join(texts), np.uint8), at)
        self.page = np.repeat(owner, np.diff(self.cut))
        self.seeds = seeds
        self.tokens = mix64(words + seeds[self.page]) if len(words) else words

    def starts(self) -> np.ndarray:
        """Where runs of RUN tokens within one page begin."""
        return np.flatnonzero(self.page[RUN - 1 :] == self.page[: max(0, len(self.page) - RUN + 1)])

    def keys(self, starts: np.ndarray) -> np.ndarray:
        """64-bit keys of the runs that begin there."""
        out = np.zeros(len(starts), np.uint64)
        for i in range(RUN):
            out = mix64(out + self.tokens[starts + i])
        return out

    def texts(self, spread_main: np.ndarray | None, spread_open: np.ndarray | None) -> list[tuple[str, int, int]]:
        """(text, tokens, tokens of boilerplate) of each page, given which tokens are boilerplate within and outside articles."""
        out, b = [], 0
        for n, blocks in enumerate(self.blocks):
            lo, hi = (int(self.cut[b]), int(self.cut[b + len(blocks)])) if blocks else (0, 0)
            covered = spread_main if self.main[n] else spread_open
            gone = int(covered[lo:hi].sum()) if covered is not None else 0
            if gone and gone < (KEPT_MAIN if self.main[n] else KEPT_OPEN) * (hi - lo):
                left = [_unique(t, covered[self.cut[b + i] : self.cut[b + i + 1]]) for i, t in enumerate(blocks)]
                out.append(("\n".join(t for t in left if t), hi - lo, gone))
            else:
                out.append(("\n".join(blocks), hi - lo, gone))
            b += len(blocks)
        return out


def _boilerplate(regions: Regions, keys: np.ndarray, main_keys: np.ndarray) -> list[tuple[str, int, int]]:
    """Texts of some pages, given the sorted keys of boilerplate outside and within articles."""
    if not len(keys):
        return regions.texts(None, None)
    starts = regions.starts()
    mine = regions.keys(starts)
    n = len(regions.tokens)
    return regions.texts(*[_spread(starts[_among(mine, k)], n) for k in (main_keys, keys)])


def _among(mine: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Which of mine are in the sorted keys."""
    if not len(keys):
        return np.zeros(len(mine), bool)
    return keys[np.minimum(np.searchsorted(keys, mine), len(keys) - 1)] == mine


def extract(pages: list[str | None]) -> list[tuple[str, int, int]]:
    """(text, tokens of the region, boilerplate tokens) of each of the pages of one host, in memory."""
    regions = Regions(pages, np.zeros(len(pages), np.uint64))
    first, count = HostSuffixArray(regions.tokens, regions.page).runs()
    common = 2 * count > len(pages)
    found = {least: np.sort(regions.keys(first[common & (count >= least)])) for least in (OPEN_PAGES, MAIN_PAGES)}
    return _boilerplate(regions, found[OPEN_PAGES], found[MAIN_PAGES])


# --- over all hosts ----------------------------------------------------------


def _chunks(batches, chunk_bytes: int):
    """(rows as columns) of about chunk_bytes of markup; the last column is the markup."""
    held, size = [], 0
    for batch in batches:
        lo = 0
        lengths = pc.fill_null(pc.binary_length(batch.column(batch.num_columns - 1)), 0).to_pylist()
        for i, n in enumerate(lengths):
            if size and size + n > chunk_bytes:
                if i > lo:
                    held.append(batch.slice(lo, i - lo))
                yield pa.Table.from_batches(held)
                held, size, lo = [], 0, i
            size += n
        if len(lengths) > lo:
            held.append(batch.slice(lo))
    if held:
        yield pa.Table.from_batches(held)


def _key_lists(lists: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, lists)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array((np.concatenate(lists) if lists else np.empty(0, np.uint64)).view(np.int64)))


def candidates(pages: DataFrame, chunk_bytes: int) -> DataFrame:
    """For pages (seed, parts, html): distinct (seed, key) of runs that may stand on most pages of their host.

    Each group of at least SMALL_GROUP pages gives the runs on half of them, smaller ones
    those on more than half. One page that is left over alone gives nothing: a run on most
    pages then stands on half of the others.
    """

    def scan(batches):
        for chunk in _chunks(batches, chunk_bytes):
            seeds = chunk.column("seed").to_numpy().view(np.uint64)
            parts = chunk.column("parts").to_numpy()
            regions = Regions(chunk.column("html").to_pylist(), seeds)
            host, size = np.unique(seeds, return_inverse=True, return_counts=True)[1:]
            first, count = HostSuffixArray(regions.tokens, regions.page).runs()
            group = size[host[regions.page[first]]]
            ok = (group >= SMALL_GROUP) & (count >= 2) & (2 * count >= group)
            first = first[ok]
            keys, owner = regions.keys(first), host[regions.page[first]]
            order = np.argsort(owner, kind="stable")
            keys, owner = keys[order], owner[order]
            cuts = np.flatnonzero(np.diff(owner, prepend=-1))
            lists = [keys[a:b] for a, b in zip(cuts, np.append(cuts[1:], len(keys)), strict=False)]
            some = np.unique(seeds)[owner[cuts]]
            small = np.flatnonzero(size[host] < SMALL_GROUP)
            starts = regions.starts()
            page = regions.page[starts]
            for p in small.tolist():
                a, b = np.searchsorted(page, [p, p + 1])
                lists.append(np.unique(regions.keys(starts[a:b])))
            # candidates need not meet; those of a large host are spread
            salt = [-1 - int(k[0] % np.uint64(SPREAD)) for k in lists[: len(some)]] + [int(lists[len(some) + i].sum(dtype=np.uint64) % np.uint64(parts[p])) if len(lists[len(some) + i]) else 0 for i, p in enumerate(small)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate([some, seeds[small]]).view(np.int64)), pa.array(salt, pa.int32()), pa.array([0] * len(some) + [int(parts[p]) for p in small], pa.int32()), _key_lists(lists)], names=["seed", "salt", "parts", "keys"]
            )
        tidy()

    def meet(table):
        parts = table.column("parts").to_numpy()
        keys = table.column("keys").combine_chunks()
        flat, at = keys.flatten().to_numpy(zero_copy_only=False), keys.offsets.to_numpy()
        at = at - at[0]
        lists = [flat[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]
        found = [k for k, n in zip(lists, parts, strict=True) if n == 0]
        alone = [k for k, n in zip(lists, parts, strict=True) if n]
        if len(alone) > 1 or alone and parts.max() > 1:
            key, count = np.unique(np.concatenate(alone), return_counts=True)
            found.append(key[2 * count >= len(alone)] if len(alone) >= SMALL_GROUP else key[2 * count > len(alone)])
        out = np.unique(np.concatenate(found)) if found else np.empty(0, np.int64)
        return pa.table({"seed": pa.array(np.full(len(out), table.column("seed")[0].as_py(), np.int64)), "key": pa.array(out.astype(np.int64))})

    dealt = pages.select("seed", "parts", "html").mapInArrow(scan, "seed long, salt int, parts int, keys array<long>")
    return dealt.groupBy("seed", "salt").applyInArrow(meet, "seed long, key long").distinct()


def _known(table: DataFrame, max_keys: int):
    """The sorted keys of a table if they are few enough to be sent to all tasks, else None."""
    if table.count() > max_keys:
        return None
    return np.sort(table.select("key").toArrow().column(0).to_numpy().view(np.uint64))


def _beside(pages: DataFrame, table: DataFrame, columns: list[str]) -> DataFrame:
    """pages with lists of the keys of their host, as the first columns."""
    lists = table.groupBy("seed").agg(*[F.sort_array(F.collect_list(F.when(F.col(c), F.col("key")))).alias(f"{c}__") for c in columns])
    none = F.array().cast("array<long>")
    return pages.join(lists, "seed", "left").select(*[F.coalesce(f"{c}__", none).alias(f"{c}__") for c in columns], *pages.columns)


def page_counts(pages: DataFrame, table: DataFrame, chunk_bytes: int, max_keys: int) -> DataFrame:
    """For pages (seed, html) and candidates (seed, key): the number of pages that each stands on."""
    few = _known(table, max_keys)

    def count(batches):
        for chunk in _chunks(batches, chunk_bytes):
            regions = Regions(chunk.column("html").to_pylist(), chunk.column("seed").to_numpy().view(np.uint64))
            starts = regions.starts()
            mine, page = regions.keys(starts), regions.page[starts]
            known = few if few is not None else np.unique(chunk.column("all__").combine_chunks().flatten().to_numpy(zero_copy_only=False).view(np.uint64))
            hit = _among(mine, known)
            mine, page = mine[hit], page[hit]
            order = np.lexsort((page, mine))
            mine, page = mine[order], page[order]
            new = np.diff(mine, prepend=mine[:1] - np.uint64(1)) != 0 if len(mine) else np.empty(0, bool)
            heads = np.flatnonzero(new)
            times = np.add.reduceat((new | (np.diff(page, prepend=-1) != 0)).astype(np.int64), heads) if len(heads) else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(regions.seeds[page[heads]].view(np.int64)), pa.array(mine[heads].view(np.int64)), pa.array(times)], names=["seed", "key", "pages"])
        tidy()

    read = pages.select("seed", "html") if few is not None else _beside(pages.select("seed", "html"), table.withColumn("all", F.lit(True)), ["all"])
    return read.mapInArrow(count, "seed long, key long, pages long").groupBy("seed", "key").agg(F.sum("pages").alias("pages"))


def extract_pages(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", chunk_bytes: int = CHUNK_BYTES, group_pages: int = GROUP_PAGES, max_keys: int = MAX_KEYS) -> DataFrame:
    """page id, url, text, n_chars (code points), n_tokens and n_repeated (tokens of the region, and those of them in boilerplate) of every page.

    chunk_bytes, group_pages and max_keys change the plan, never the result.
    """
    seed = F.xxhash64(split_url(F.col(url))[0])
    rows = pages.select(F.col(key).alias("page_id"), F.col(url).alias("url"), seed.alias("seed"), F.col(html).cast("string").alias("html"))
    hosts = pages.select(seed.alias("seed")).groupBy("seed").agg(F.count("*").alias("size"))
    large = hosts.where(F.col("size") > group_pages).select("seed", F.ceil(F.col("size") / group_pages).cast("int").alias("parts"))
    if large.count() <= MAX_BROADCAST:
        large = F.broadcast(large)
    dealt = rows.select("seed", "html").join(large, "seed", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    found = stage(candidates(dealt, chunk_bytes), "html-runs")
    counted = page_counts(rows, found, chunk_bytes, max_keys) if not found.isEmpty() else found.withColumn("pages", F.lit(0).cast("long"))
    boiler = counted.join(hosts, "seed").where((2 * F.col("pages") > F.col("size")) & (F.col("pages") >= min(MAIN_PAGES, OPEN_PAGES)))
    boiler = stage(boiler.select("seed", "key", (F.col("pages") >= MAIN_PAGES).alias("main"), (F.col("pages") >= OPEN_PAGES).alias("open")), "html-boilerplate")
    drop_staged(found)
    few = [_known(boiler.where(c), max_keys) for c in ("open", "main")]
    sent = few[0] is not None and few[1] is not None
    columns = ["page_id", "url", "seed", "html"]

    def run(batches):
        for chunk in _chunks(batches, chunk_bytes):
            regions = Regions(chunk.column("html").to_pylist(), chunk.column("seed").to_numpy().view(np.uint64))
            known = few if sent else [np.unique(chunk.column(f"{c}__").combine_chunks().flatten().to_numpy(zero_copy_only=False).view(np.uint64)) for c in ("open", "main")]
            texts = _boilerplate(regions, *known)
            yield pa.RecordBatch.from_arrays(
                [chunk.column("page_id").combine_chunks(), chunk.column("url").combine_chunks(), pa.array([t for t, _, _ in texts], pa.string()), pa.array([n for _, n, _ in texts], pa.int64()), pa.array([n for _, _, n in texts], pa.int64())],
                names=["page_id", "url", "text", "n_tokens", "n_repeated"],
            )
        tidy()

    kind = pages.schema[key].dataType.simpleString()
    read = rows.select(*columns) if sent else _beside(rows.select(*columns), boiler, ["open", "main"])
    out = read.mapInArrow(run, f"page_id {kind}, url string, text string, n_tokens long, n_repeated long")
    return out.select(F.col("page_id").alias(key), F.col("url").alias(url), "text", F.length("text").cast("long").alias("n_chars"), "n_tokens", "n_repeated")
