"""Main text of web pages: what a host repeats leaves, then what structure sets apart.

A page is cut into the text of its main region and its furniture, the text that
structure sets apart (menus, footers, adverts, comments). All token streams of a
host, furniture included, are concatenated and their suffixes sorted by their first
tokens, so that equal runs lie side by side and the different texts that share one
are counted. Runs that too large a part of the host's texts share, or that stand as
furniture on several, are boilerplate and leave every text; furniture leaves as such.

A host of many bytes is dealt in shards by text. Each proposes the runs that are
frequent enough in it to be so in the host: one that holds a share of all texts holds
that share of some shard's. Proposed runs are counted in all shards, so the number of
shards changes no answer.
"""

from __future__ import annotations

import html
import re
import struct
from collections import Counter
from dataclasses import dataclass
from hashlib import blake2b

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .substring_dedup import digests
from .textvec import space_table, span_hashes, word_bounds


@dataclass(frozen=True)
class HtmlConfig:
    run_tokens: int = 8  # shortest repeated run
    least_pages: int = 4  # different texts of a host that must share a run, where pages mark no main region
    main_pages: int = 10  # the same for text of an article or main element
    side_pages: int = 2  # different texts whose furniture must share a run
    main_share: float = 0.5  # share of a host's different texts, for text of an article or main element
    body_share: float = 0.2  # the same for pages that mark no main region
    side_share: float = 0.05  # the same for furniture
    shard_bytes: int = 6 << 20  # html of a shard, on average
    list_runs: int = 50_000  # proposed runs that are counted at once
    broadcast_hosts: int = 100_000  # most hosts of several shards, counted, that are sent to every task


#: Elements whose content is never main text, and names in class, id or role that say the same.
DROPPED = set("nav footer aside form button menu dialog head noscript object canvas audio video label fieldset".split())
SAID = set(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar menu nav navbar navigation breadcrumb "
    "breadcrumbs footer header masthead topbar comment comments disqus replies respond cookie cookies consent gdpr notice notices popup modal overlay "
    "newsletter subscribe subscription share sharing social related recommended widget toolbar pagination pager search complementary contentinfo "
    "alert".split()
)
BLOCKS = set(
    "p div h1 h2 h3 h4 h5 h6 li ul ol dl dt dd table thead tbody tfoot tr td th caption section article main header footer nav aside blockquote pre "
    "figure figcaption address hr br form fieldset legend option details summary body html head title center".split()
)
VOID = set("area base br col embed hr img input link meta param source track wbr".split())
_TAG = re.compile(
    r"<!--.*?(?:-->|\Z)|<(script|style|template|iframe|textarea|select|svg|math|title)\b[^>]*>.*?(?:</\1\s*>|\Z)"
    r"|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>|</?[a-zA-Z][^>]*>|<[!?/][^>]*>",
    re.S | re.I,
)
_MARK = re.compile(r"""\b(?:class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
#: Elements that an end tag does not reach across, and those that have their own.
CELLS = frozenset("table td th caption".split())
FENCE = dict.fromkeys("td th tr thead tbody tfoot caption".split(), frozenset(["table"])) | {"table": frozenset(), "html": frozenset(), "body": frozenset(), "li": CELLS | {"ul", "ol"}, "dt": CELLS | {"dl"}, "dd": CELLS | {"dl"}}
#: Start tags that close an open element whose end tag may be left out: which elements, and where the search ends.
CLOSES = {
    **dict.fromkeys("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split(), (("p",), CELLS | {"button", "object"})),
    "li": (("li",), CELLS | {"ul", "ol"}),
    **dict.fromkeys(("dt", "dd"), (("dt", "dd"), CELLS | {"dl"})),
    **dict.fromkeys(("td", "th"), (("td", "th"), frozenset(("table", "tr")))),
    "tr": (("tr",), frozenset(["table"])),
    **dict.fromkeys(("thead", "tbody", "tfoot"), (("thead", "tbody", "tfoot"), frozenset(["table"]))),
}


def _said(attributes: str) -> bool:
    """Whether a whole token of class, id or role is such a name, or is made of nothing else, as cookie-notice is."""
    for m in _MARK.findall(attributes):
        for token in m.lower().strip("\"'").split():
            if token in SAID or (all(x in SAID for x in token.replace("_", "-").split("-"))):
                return True
    return False


def _above(names: list[str], wanted, fence) -> int:
    """Place of the innermost open element with a wanted name, -1 if a fence or the root comes first."""
    for k in range(len(names) - 1, -1, -1):
        if names[k] in wanted:
            return k
        if names[k] in fence:
            return -1
    return -1


def main_text(page: str) -> tuple[str, bool]:
    """Text of the page's main region with single spaces, and whether an element marked it."""
    return page_texts(page)[:2]


def page_texts(page: str) -> tuple[str, bool, str]:
    """Text of the page's main region with single spaces, whether an element marked it, and all other text.

    Outside of an article, nothing that holds an article or main is dropped: the scan
    goes back to the dropped element as soon as one opens in it.
    """
    every, marked, apart = [], [], []  # text outside and inside of article or main, and what is dropped
    names, places, opened = [], [], Counter()  # open elements, their tags, and how many of a name
    drop, back = -1, None  # depth of the element being dropped, and where to go back to, also in apart
    holds = set()  # tags that are not dropped
    inside = {"article": 0, "main": 0}
    at = k = 0
    tags = list(_TAG.finditer(page))

    def put(s: str):
        if drop >= 0:
            apart.append(s)
        elif s:
            (marked if inside["article"] or inside["main"] else every).append(s)

    def close(to: int):
        nonlocal drop
        opened.subtract(names[to:])
        del names[to:], places[to:]
        if to <= drop:
            drop = -1

    while k < len(tags):
        m = tags[k]
        k += 1
        if m.start() > at:
            put(page[at : m.start()])
        at = m.end()
        name = (m[3] or "").lower()
        if not name:
            put(" " if m[1] else "")
            continue
        closing, attributes = bool(m[2]), m[4] or ""
        if closing:
            to = _above(names, (name,), FENCE.get(name, CELLS)) if opened[name] else -1
            # An end tag closes what is open in its element; that of an inline element reaches no block.
            if to >= 0 and (name in BLOCKS or name in DROPPED or not any(x in BLOCKS for x in names[to + 1 :])):
                held = drop >= 0
                dropped = held and to == drop
                close(to)
                if dropped or (held and drop >= 0):
                    continue
            elif drop >= 0:
                continue
            if name in BLOCKS:
                put(" ")
            if name in inside:
                inside[name] = max(0, inside[name] - 1)
            continue
        if name in CLOSES and any(opened[x] for x in CLOSES[name][0]):
            to = _above(names, *CLOSES[name])
            if to >= 0:
                close(to)
        if name in BLOCKS:
            put(" ")
        if name in VOID or attributes.endswith("/"):
            continue
        if drop >= 0:
            if name in inside and not back[2]:
                holds.update(places[drop:])
                k, at = back[:2]
                del apart[back[3] :]
                close(drop)
                continue
        else:
            in_main = inside["article"] or inside["main"]
            says = name in DROPPED or (name == "header" and not in_main) or (attributes and name not in ("html", "body") and _said(attributes))
            if says and k - 1 not in holds and (name not in inside or inside["article"]):
                drop, back = len(names), (k - 1, m.start(), inside["article"], len(apart))
                apart.append(" ")
            elif name in inside:
                inside[name] += 1
                put(" ")
        opened[name] += 1
        names.append(name)
        places.append(k - 1)
    if at < len(page):
        put(page[at:])
    flat = lambda parts: " ".join(html.unescape("".join(parts)).split())
    text, body = flat(marked), flat(every)
    if text:
        return text, True, flat([*apart, " ", *every])
    return body, False, flat(apart)


def suffix_runs(data: np.ndarray, off: np.ndarray, tokens: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Bounds of tokens, first tokens of texts, and the suffixes of `tokens` tokens or more in order with the number of their run.

    Suffixes are ranked by doubling until their first `tokens` tokens decide; equal
    ranks are neighbours in the suffix array with a common prefix of that length.
    """
    starts, ends, at = word_bounds(data, off, space_table())
    n = len(starts)
    text = np.repeat(np.arange(len(off) - 1), np.diff(at))
    none = np.zeros(0, np.int64)
    if n < tokens:
        return starts, ends, at, none, none
    rank = np.unique(span_hashes(data, starts, ends), return_inverse=True)[1].astype(np.int64)
    length = 1
    while length < tokens:
        step = min(length, tokens - length)
        ahead = np.full(n, -1, np.int64)
        ahead[: n - step] = rank[step:]
        rank = np.unique(rank * (n + 1) + ahead + 1, return_inverse=True)[1].astype(np.int64)
        length += step
    whole = np.zeros(n, bool)
    whole[: n - tokens + 1] = text[: n - tokens + 1] == text[tokens - 1 :]
    suffix = np.flatnonzero(whole)
    suffix = suffix[np.argsort(rank[suffix], kind="stable")]
    r = rank[suffix]
    return starts, ends, at, suffix, np.cumsum(np.append(True, r[1:] != r[:-1])) - 1 if len(r) else none


def pages_of(run: np.ndarray, page: np.ndarray, runs: int) -> np.ndarray:
    """Number of different pages of each run."""
    both = np.unique(run.astype(np.int64) << 32 | page) >> 32
    return np.bincount(both, minlength=runs)


def covered(n: int, first: np.ndarray, tokens: int) -> np.ndarray:
    """Which of n tokens lie in a run that starts at one of first."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, first, 1)
    np.add.at(edge, first + tokens, -1)
    return np.cumsum(edge[:-1]) > 0


def boilerplate(cfg: HtmlConfig, n, pages, side):
    """Whether a run of so many pages, so many of them with it in their furniture, leaves main text, and whether it leaves other text; arrays or columns."""
    least = lambda floor, share: (pages >= floor) & (pages > share * n)
    main = least(cfg.main_pages, cfg.main_share)
    return main, main | least(cfg.least_pages, cfg.body_share) | ((side >= cfg.side_pages) & (side > cfg.side_share * n))


def _pack(text: str, marked: bool, apart: str) -> bytes:
    raw = text.encode()
    return zstandard.ZstdCompressor(level=1).compress(struct.pack("<Q?", len(raw), marked) + raw + apart.encode())


class Shard:
    """Texts of a host or a shard of it. Equal main texts are one page, so copies of an article are no reason to cut it from all of them."""

    def __init__(self, packed: list[bytes], cfg: HtmlConfig):
        self.cfg = cfg
        read = zstandard.ZstdDecompressor()
        texts: dict[bytes, int] = {}
        sides: dict[tuple[int, bytes], int] = {}
        row, side, flags = [], [], []
        for z in packed:
            raw = read.decompress(z)
            size, marked = struct.unpack_from("<Q?", raw)
            k = texts.setdefault(raw[9 : 9 + size], len(texts))
            row.append(k)
            flags.append(marked)
            side.append(sides.setdefault((k, raw[9 + size :]), len(sides)))
        self.n = len(texts)
        self.row, self.side = np.array(row, np.int64), np.array(side, np.int64) + self.n
        self.texts = list(texts)
        every = [*texts, *[t for _, t in sides]]
        off = np.zeros(len(every) + 1, np.int64)
        np.cumsum([len(t) for t in every], out=off[1:])
        self.data, self.off = np.frombuffer(b"".join(every), np.uint8), off
        self.page = np.append(np.arange(self.n), np.array([k for k, _ in sides], np.int64))  # of each text
        marked = np.zeros(self.n, bool)
        np.logical_or.at(marked, self.row, np.array(flags, bool))
        self.main = np.append(marked, np.zeros(len(sides), bool))
        self.starts, self.ends, self.at, self.suffix, self.run = suffix_runs(self.data, off, cfg.run_tokens)
        self.of = np.searchsorted(self.at, self.suffix, "right") - 1  # text of each suffix
        self.runs = int(self.run[-1]) + 1 if len(self.run) else 0

    def counts(self) -> tuple[np.ndarray, np.ndarray]:
        """Pages of each run, and pages that have it in their furniture."""
        side = self.of >= self.n
        return pages_of(self.run, self.page[self.of], self.runs), pages_of(self.run[side], self.page[self.of[side]], self.runs)

    def digests(self) -> np.ndarray:
        """A digest of each run, equal in all shards."""
        first = self.suffix[np.flatnonzero(np.diff(self.run, prepend=-1))]
        return digests(span_hashes(self.data, self.starts, self.ends), self.cfg.run_tokens)[first].view(np.int64) if self.runs else np.zeros(0, np.int64)

    def without(self, main: np.ndarray, other: np.ndarray) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Texts of rows without the runs that leave, words of a row in such runs, and words of its furniture."""
        gone = np.where(self.main[self.of], main[self.run], other[self.run])
        cover = covered(len(self.starts), self.suffix[gone], self.cfg.run_tokens)
        words = np.diff(self.at)
        hit = np.diff(np.append(0, np.cumsum(cover))[self.at])
        texts = list(self.texts)
        for k in np.flatnonzero(hit[: self.n]):
            keep = np.flatnonzero(~cover[self.at[k] : self.at[k + 1]]) + self.at[k]
            texts[k] = b" ".join(self.data[self.starts[i] : self.ends[i]].tobytes() for i in keep)
        return [texts[k].decode() for k in self.row], hit[self.row] + hit[self.side], words[self.side]


OUT = "page_id long, url string, text string, n_chars long, repeated_words long, furniture_words long"


def _rows(ids, urls, shard: Shard, main: np.ndarray, other: np.ndarray) -> pa.Table:
    texts, repeated, apart = shard.without(main, other)
    return pa.table([ids, urls, pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), pa.array(repeated.astype(np.int64)), pa.array(apart.astype(np.int64))], names=[c.split()[0] for c in OUT.split(", ")])


def _parse(batches):
    """(page_id, url, host, shards, html) -> (page_id, url, host, shards, shard, packed); equal main texts share a shard."""
    names = ["page_id", "url", "host", "shards", "shard", "packed"]
    for b in batches:
        for lo in range(0, b.num_rows, 200):
            part = b.slice(lo, 200)
            got = [page_texts(x or "") for x in part.column(4).to_pylist()]
            shards = part.column(3).to_pylist()
            shard = [int.from_bytes(blake2b(t.encode(), digest_size=8).digest(), "little") % k if k > 1 else 0 for (t, _, _), k in zip(got, shards)]
            yield pa.RecordBatch.from_arrays([*part.columns[:3], part.column(3).cast(pa.int32()), pa.array(shard, pa.int32()), pa.array([_pack(*g) for g in got], pa.binary())], names=names)


def _whole(cfg: HtmlConfig):
    """A host of one shard: its rows without their runs."""

    def run(group: pa.Table) -> pa.Table:
        s = Shard(group.column("packed").to_pylist(), cfg)
        return _rows(group.column("page_id"), group.column("url"), s, *boilerplate(cfg, s.n, *s.counts()))

    return run


def _proposed(cfg: HtmlConfig):
    """A shard as one row, with the runs that can be boilerplate of the host."""

    def run(group: pa.Table) -> pa.Table:
        z = group.column("packed").to_pylist()
        s = Shard(z, cfg)
        pages, side = s.counts()
        may = (pages > min(cfg.main_share, cfg.body_share) * s.n) | (side > cfg.side_share * s.n)
        one = lambda v, t: pa.array([v], pa.list_(t))
        return pa.table(
            [group.column("host").slice(0, 1), group.column("shard").slice(0, 1), group.column("shards").slice(0, 1), pa.array([s.n], pa.int64()), one(group.column("page_id").to_pylist(), pa.int64()), one(group.column("url").to_pylist(), pa.string()), one(z, pa.binary()), one(s.digests()[may].tolist(), pa.int64())],
            names=["host", "shard", "shards", "texts", "ids", "urls", "packed", "runs"],
        )

    return run


def _recount(cfg: HtmlConfig):
    """(host, packed, asked runs) -> (host, run, pages, side) of those that the shard holds."""

    def run(batches):
        for b in batches:
            for k in range(b.num_rows):
                s = Shard(b.column(1)[k].as_py(), cfg)
                d = s.digests()
                hit = np.flatnonzero(np.isin(d, np.array(b.column(2)[k].as_py(), np.int64)))
                pages, side = s.counts()
                yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[k].as_py()] * len(hit), pa.string()), pa.array(d[hit]), pa.array(pages[hit].astype(np.int64)), pa.array(side[hit].astype(np.int64))], names=["host", "run", "pages", "side"])

    return run


def _settle(cfg: HtmlConfig):
    """(ids, urls, packed, runs that leave main text, runs that leave other text) -> rows."""

    def run(batches):
        for b in batches:
            for k in range(b.num_rows):
                s = Shard(b.column(2)[k].as_py(), cfg)
                d = s.digests()
                main, other = (np.isin(d, np.array(b.column(c)[k].as_py() or [], np.int64)) for c in (3, 4))
                yield from _rows(pa.array(b.column(0)[k].as_py(), pa.int64()), pa.array(b.column(1)[k].as_py(), pa.string()), s, main, other).to_batches()

    return run


def _large_hosts(p: DataFrame, cfg: HtmlConfig) -> DataFrame:
    """Rows of hosts of several shards: proposed runs are counted in all of a host's shards before any leaves."""
    shard = "host string, shard int, shards int, texts long, ids array<long>, urls array<string>, packed array<binary>, runs array<long>"
    g = stored(p.repartition("host", "shard").groupBy("host", "shard").applyInArrow(_proposed(cfg), shard), "shards")
    hosts = g.groupBy("host").agg(F.sum("texts").alias("n"), F.max("shards").alias("shards"))
    asked = g.select("host", F.explode("runs").alias("run")).distinct()
    lists = asked.join(asked.groupBy("host").agg(F.ceil(F.count("*") / cfg.list_runs).alias("lists")), "host")
    lists = lists.groupBy("host", F.pmod(F.xxhash64("run"), "lists").alias("list")).agg(F.collect_list("run").alias("asked"))
    every = lambda x: x.join(hosts.select("host", "shards"), "host").withColumn("shard", F.explode(F.sequence(F.lit(0), F.col("shards") - 1))).drop("shards")
    found = g.select("host", "shard", "packed").join(every(lists), ["host", "shard"]).select("host", "packed", "asked").mapInArrow(_recount(cfg), "host string, run long, pages long, side long")
    total = found.groupBy("host", "run").agg(F.sum("pages").alias("pages"), F.sum("side").alias("side")).join(hosts.select("host", "n"), "host")
    main, other = boilerplate(cfg, F.col("n"), F.col("pages"), F.col("side"))
    # A run that leaves is held by a share of the texts, so a host has no more of them than some texts have words.
    verdict = stored(total.where(other).groupBy("host").agg(F.collect_list(F.when(main, F.col("run"))).alias("main"), F.collect_list("run").alias("other")), "runs")
    return g.join(every(verdict), ["host", "shard"], "left").select("ids", "urls", "packed", "main", "other").mapInArrow(_settle(cfg), OUT)


def extract(pages: DataFrame, cfg: HtmlConfig = HtmlConfig()) -> DataFrame:
    """One row per input row: page_id, url, text, n_chars (code points), repeated_words (words of the page in runs that leave), furniture_words.

    Null html is empty and gives an empty text. Pages without a host in their url,
    or without url, form one host. Rows that repeat an id stay apart; those of equal
    main text count as one page when runs are counted and get the same text. An empty table gives no rows; other columns are not read.
    """
    pages = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), "^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)).alias("host"), F.coalesce("html", F.lit("")).alias("html"))
    # Only hosts of more than one shard are listed: a row for each shard_bytes of input at most.
    sizes = pages.groupBy("host").agg(F.ceil(F.sum(F.octet_length("html")) / cfg.shard_bytes).cast("int").alias("shards")).where("shards > 1")
    sizes = stored(sizes, "hosts")
    listed = sizes.count()
    p = pages.join(F.broadcast(sizes) if listed <= cfg.broadcast_hosts else sizes, "host", "left").select("page_id", "url", "host", F.coalesce("shards", F.lit(1)).alias("shards"), "html")
    parsed = lambda x: x.mapInArrow(_parse, "page_id long, url string, host string, shards int, shard int, packed binary")
    small = parsed(p.where("shards = 1") if listed else p).repartition("host").groupBy("host").applyInArrow(_whole(cfg), OUT)
    return small.unionByName(_large_hosts(parsed(p.where("shards > 1")), cfg)) if listed else small
