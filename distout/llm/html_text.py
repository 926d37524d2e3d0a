"""Main text of HTML pages: block parsing and a host suffix array against boilerplate.

1. Each page is cut into blocks, with what its elements say about them: inside the page's main element
   (article, main, or their usual roles and classes), page furniture (menus, headers, footers,
   sidebars, notices, adverts, forms, reader comments, scripts, styles), or neither ("open"). That is one vote.
2. The other vote is the host's. The token streams of all blocks of a host's pages, in and out of main elements, are
   concatenated (stream ends are unique separators) and their suffixes sorted by prefix doubling until ``MIN_RUN`` tokens
   decide the order; equal prefixes next to each other are one run. The array is kept in chunks of pages: each chunk
   sorts its own suffixes, and runs of different chunks meet under a 64-bit hash of their tokens, so what counts as a
   repeat depends on the whole host and not on the chunks.

   * Outside main elements a run is a repeat if ``MIN_PAGES`` distinct page texts hold it; copies of a page (equal
     text without furniture) count once.
   * Inside main elements texts quote and copy each other, so a run is template only if ``TEMPLATE_SHARE`` of all
     pages of the host hold it, of ``TEMPLATE_PAGES`` at least. A run that common is so in some chunk, too: the
     chunks name candidates, which are then counted in all chunks. A page of whose main text template covers half
     or more is a copied article and stays whole.

   Overlapping runs join into the long repeated substrings, whose tokens are covered.
3. Furniture goes by the first vote. Of open and main blocks the tokens go that repeats or template cover: unique runs stay.

Character references are decoded, white space in a block becomes one space, blocks are trimmed and
joined by an empty line. Edges: null and empty pages have an empty text; unclosed and stray tags
are tolerated as browsers do; null or hostless URLs share one host; repeated pages are separate rows, spread over chunks;
very long pages are one row (their chunk is sized by bytes too); an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
import re
from html import unescape

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, per_batch

CHUNK_PAGES = 200
CHUNK_BYTES = 8 << 20
#: Bytes of pages a task reads at once, on average.
PART_BYTES = 16 << 20
MIN_RUN = 8
MIN_PAGES = 3
TEMPLATE_SHARE = 2 / 3
TEMPLATE_PAGES = 10
#: Hosts of more than a chunk that may be broadcast.
BROADCAST_HOSTS = 100_000

MAIN, OPEN, FURNITURE = 0, 1, 2

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:"[^"]*"|'[^']*'|[^>"'])*)>|<[!?/][^>]*>""", re.DOTALL)
_ATTR = re.compile(r"""\b(class|id|role|itemprop|hidden|aria-hidden)\b(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.IGNORECASE)
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")

RAW = frozenset("script style textarea title xmp iframe noembed noframes".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body button caption center dd details dialog div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre search section select summary table tbody td "
    "tfoot th thead tr ul".split()
)
GONE = frozenset(
    "head script style template noscript svg math canvas iframe object audio video nav menu footer aside form fieldset button select "
    "option textarea input label dialog search".split()
)
GONE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
GONE_NAMES = frozenset(
    "ad ads adbox advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu "
    "breadcrumb breadcrumbs masthead footer sidebar aside widget related recommended share sharing social comment comments commentlist "
    "disqus replies reply respond cookie cookies consent gdpr notice notices popup modal newsletter subscribe subscription signup login "
    "pagination pager toolbar copyright disclaimer alert".split()
)
MAIN_NAMES = (("article", "body"), ("article", "content"), ("article", "text"), ("post", "content"), ("post", "body"), ("entry", "content"), ("story", "body"), ("main", "content"))


def _place(name: str, attributes: str, inside_main: bool) -> tuple[bool, int]:
    """(furniture, strength as a main element) of an element."""
    words: set[str] = set()
    role = prop = ""
    hidden = False
    for key, a, b, c in _ATTR.findall(attributes):
        key, value = key.lower(), a or b or c
        if key in ("class", "id"):
            words |= {w.lower() for w in _WORDS.findall(value)}
        elif key == "role":
            role = value.lower()
        elif key == "itemprop":
            prop = value.lower()
        else:
            hidden = hidden or key == "hidden" or value.lower() == "true"
    if name in ("html", "body"):
        return False, 0
    if name in GONE or role in GONE_ROLES or hidden or words & GONE_NAMES:
        return True, 0
    if (name == "header" or "header" in words) and not inside_main:
        return True, 0
    if name == "article" or prop == "articlebody":
        return False, 3
    if name == "main" or role in ("main", "article"):
        return False, 2
    return False, 1 if any(set(m) <= words for m in MAIN_NAMES) else 0


def blocks(html: str) -> list[tuple[int, str]]:
    """(kind, text) of a page's blocks in page order."""
    found: list[tuple[bool, int, str]] = []
    stack: list[tuple[str, bool, int]] = []  # name, furniture, main strengths met (bit mask)
    text: list[str] = []
    gone, mask = False, 0

    def flush():
        if text:
            line = " ".join(unescape("".join(text)).split())
            text.clear()
            if line:
                found.append((gone, mask, line))

    def close(depth: int):
        nonlocal gone, mask
        del stack[depth:]
        gone, mask = (stack[-1][1], stack[-1][2]) if stack else (False, 0)

    def open_depth(names: tuple[str, ...], stops: tuple[str, ...]) -> int | None:
        for k in range(len(stack) - 1, -1, -1):
            if stack[k][0] in names:
                return k
            if stack[k][0] in stops or (stack[k][0] in BLOCK and "p" in names):
                return None
        return None

    at, end = 0, len(html)
    while at < end:
        m = _TAG.search(html, at)
        if not m:
            text.append(html[at:])
            break
        if m.start() > at:
            text.append(html[at : m.start()])
        at = m.end()
        name = (m.group(2) or "").lower()
        if not name:
            continue
        if m.group(1):
            if name in BLOCK:
                flush()
            depth = next((k for k in range(len(stack) - 1, -1, -1) if stack[k][0] == name), None)
            if depth is not None:
                if name not in BLOCK and any(n in BLOCK for n, _, _ in stack[depth:]):
                    continue  # an inline end tag never closes a block
                close(depth)
            continue
        if name == "br":
            text.append(" ")
            continue
        if name in BLOCK:
            flush()
            depth = open_depth(("p",), ()) if name != "li" else open_depth(("li",), ("ul", "ol", "menu"))
            if name in ("dt", "dd"):
                depth = open_depth(("dt", "dd"), ("dl",))
            elif name in ("td", "th"):
                depth = open_depth(("td", "th"), ("tr", "table"))
            elif name == "tr":
                depth = open_depth(("tr",), ("table",))
            if depth is not None:
                close(depth)
        if name in RAW:
            stop = re.compile(f"</{name}", re.IGNORECASE).search(html, at)
            at = stop.start() if stop else end
        if name in VOID:
            continue
        furniture, strength = _place(name, m.group(3), mask > 0)
        gone = gone or furniture
        if strength and not gone:
            mask |= 1 << strength
        stack.append((name, gone, mask))
    flush()
    best = max((m for g, m, _ in found if not g), default=0).bit_length() - 1
    if best > 0:
        return [(MAIN if not g and m >> best & 1 else FURNITURE, t) for g, m, t in found]
    return [(FURNITURE if g else OPEN, t) for g, m, t in found]


def suffix_classes(tokens: np.ndarray, lengths: np.ndarray, min_run: int = MIN_RUN) -> tuple[np.ndarray, np.ndarray]:
    """The concatenated streams' suffixes, sorted by their first ``min_run`` tokens: places in order, and per place in that
    order the number of its class (equal prefixes). Stream i has ``lengths[i]`` of the ``tokens``; a separator behind it takes
    a place, too."""
    n = len(tokens) + len(lengths)
    real = np.ones(n, bool)
    real[np.cumsum(lengths + 1) - 1] = False
    rank = np.empty(n, np.int64)
    rank[real] = tokens
    rank[~real] = tokens.max(initial=0) + 1 + np.arange(len(lengths))  # unique: no common prefix goes on over it
    length = 1
    while True:
        step = min(length, min_run - length)
        tail = np.zeros(n, np.int64)
        if step:
            tail[: n - step] = rank[step:] + 1
        keys = rank * (int(rank.max(initial=0)) + 2) + tail
        order = np.argsort(keys, kind="stable")  # the suffixes, sorted by their first length + step tokens
        keys = keys[order]
        sorted_rank = np.cumsum(np.concatenate([[False], keys[1:] != keys[:-1]]))
        rank = np.empty(n, np.int64)
        rank[order] = sorted_rank
        length += step
        if length >= min_run:
            return order, sorted_rank


def joined_runs(begins: np.ndarray, n: int, min_run: int = MIN_RUN) -> np.ndarray:
    """True where one of ``n`` tokens lies in a run that begins at one of the places ``begins``."""
    turn = np.zeros(n + min_run + 1, np.int64)
    np.add.at(turn, begins, 1)
    np.add.at(turn, begins + min_run, -1)
    return np.cumsum(turn)[:n] > 0


def text_key(page: list[tuple[int, str]]) -> int:
    """Of a page's text without furniture: copies of a page share it, whatever stands around their text."""
    own = [t for k, t in page if k != FURNITURE] or [t for _, t in page]
    return int.from_bytes(hashlib.blake2b("\n".join(own).encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little", signed=True)


OUTER, INNER = 0, 1


class Streams:
    """The token streams of the pages of one chunk. Each page has two: the blocks outside its main element, and
    those of the main element. Blocks come as columns: kind and text of each, and how many each page has."""

    def __init__(self, kinds: np.ndarray, texts: pa.Array, per_page: np.ndarray):
        self.kinds, self.block_texts, self.n_pages = kinds, texts, len(per_page)
        words = pc.split_pattern(texts, " ")
        coded = words.flatten().dictionary_encode()
        number, ends = coded.indices.to_numpy(zero_copy_only=False), words.offsets.to_numpy().astype(np.int64)
        self.distinct = coded.dictionary.to_pylist()
        self.size = np.diff(ends)
        self.block_page = np.repeat(np.arange(self.n_pages), per_page)
        stream = 2 * self.block_page + (kinds == MAIN)
        blocks_ = np.argsort(stream, kind="stable")
        size = self.size[blocks_]
        self.block = np.repeat(blocks_, size)
        self.tokens = number[np.repeat(ends[blocks_] - (np.cumsum(size) - size), size) + np.arange(len(number))]
        self.begin = np.empty(len(kinds), np.int64)  # of each block in the streams
        self.begin[blocks_] = np.cumsum(size) - size
        self.lengths = np.bincount(stream, self.size, 2 * self.n_pages).astype(np.int64)
        self.page, self.zone = self.block_page[self.block], (kinds == MAIN).astype(np.int8)[self.block]

    def runs(self) -> tuple[np.ndarray, np.ndarray]:
        """(hash, first token's place in the concatenated streams) of every run of ``MIN_RUN`` tokens. The hashes are
        the same in every process."""
        of_token = np.frombuffer(b"".join(xxhash.xxh64_digest(t.encode()) for t in self.distinct), np.uint64)
        flat = of_token[self.tokens]
        n = max(0, len(flat) - MIN_RUN + 1)
        h = np.zeros(n, np.uint64)
        for i in range(MIN_RUN):
            h *= np.uint64(0x9E3779B97F4A7C15)
            h += flat[i : i + n]
            h ^= h >> np.uint64(31)
        left = np.repeat(np.cumsum(self.lengths), self.lengths) - np.arange(len(flat))
        at = np.flatnonzero(left[:n] >= MIN_RUN)
        return h[at].view(np.int64), at

    def sorted_runs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(class, hash, place) of every run, in the order of the suffix array."""
        h, at = self.runs()
        of_place = np.zeros(int(self.lengths.sum()), np.int64)
        of_place[at] = h
        whole = np.zeros(len(of_place), bool)
        whole[at] = True
        order, number = suffix_classes(self.tokens, self.lengths)
        separators = np.cumsum(self.lengths + 1) - 1
        token = np.ones(len(order), bool)
        token[separators] = False
        place = np.cumsum(token) - 1  # without separators
        keep = token[order]
        order, number = place[order[keep]], number[keep]
        some = whole[order]
        return number[some], of_place[order[some]], order[some]

    def seen(self, keys: list[int], settled: bool) -> tuple[list[np.ndarray], list[np.ndarray]]:
        """What the host must know of this chunk: of runs outside main elements distinct (run, text key) pairs, of a run with
        more than ``MIN_PAGES`` keys so many; and (run, pages) of the runs in main elements that ``TEMPLATE_SHARE`` of
        the chunk's pages hold. ``settled``: no other chunk has a say, so rarer runs are left out."""
        number, h, place = self.sorted_runs()
        key = np.array(keys, np.int64)[self.page[place]]
        found = []
        for zone, owner in ((OUTER, key), (INNER, self.page[place])):
            some = np.flatnonzero(self.zone[place] == zone)
            c, own, run = number[some], owner[some], h[some]
            order = np.lexsort((own, c))
            c, own, run = c[order], own[order], run[order]
            new = np.ones(len(c), bool)
            new[1:] = (c[1:] != c[:-1]) | (own[1:] != own[:-1])
            c, own, run = c[new], own[new], run[new]
            first = np.flatnonzero(np.concatenate([[True], c[1:] != c[:-1]])) if len(c) else np.zeros(0, np.int64)
            held = np.diff([*first, len(c)])
            if zone == OUTER:
                rank = np.arange(len(c)) - np.repeat(first, held)
                keep = (rank < MIN_PAGES) & (np.repeat(held, held) >= (MIN_PAGES if settled else 1))
                found.append([run[keep], own[keep]])
            else:
                keep = held >= max(1, TEMPLATE_SHARE * self.n_pages)
                found.append([run[first[keep]], held[keep]])
        return found[0], found[1]

    def holders(self, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(run, pages of this chunk whose main element holds it) for the ``wanted`` runs that occur."""
        h, at = self.runs()
        hit = (self.zone[at] == INNER) & np.isin(h, wanted)
        pairs = np.unique(np.stack([h[hit], self.page[at[hit]]]), axis=1)
        return np.unique(pairs[0], return_counts=True)

    def covered_by(self, repeats: np.ndarray, template: np.ndarray) -> np.ndarray:
        """True where a token lies in a repeat outside, or in template inside a main element (pages that template covers
        by half or more aside)."""
        h, at = self.runs()
        inner = self.zone[at] == INNER
        hit = np.where(inner, np.isin(h, template), np.isin(h, repeats))
        covered = joined_runs(at[hit], len(self.page))
        main = self.zone == INNER
        all_of = np.bincount(self.page[main], minlength=self.n_pages)
        gone = np.bincount(self.page[main & covered], minlength=self.n_pages)
        covered[main & (2 * gone >= all_of)[self.page]] = False
        return covered

    def texts(self, covered: np.ndarray) -> tuple[list[str], list[int], list[int], list[int]]:
        """Per page: its text, furniture blocks (gone by their elements), such blocks that repeats cover too, and
        tokens of other blocks that went because a repeat or template covers them."""
        hidden = np.bincount(self.block, covered, len(self.kinds)).astype(np.int64)
        tag = self.kinds == FURNITURE
        by_tag, by_both, by_run = (
            np.bincount(self.block_page, x, self.n_pages).astype(np.int64).tolist() for x in (tag, tag & (hidden == self.size), np.where(tag, 0, hidden))
        )
        parts: list[list[str]] = [[] for _ in range(self.n_pages)]
        kept = np.flatnonzero(~tag & (hidden < self.size))
        for b, text in zip(kept.tolist(), self.block_texts.take(pa.array(kept)).to_pylist()):
            if hidden[b]:
                inside = covered[self.begin[b] : self.begin[b] + self.size[b]]
                text = " ".join(t for t, c in zip(text.split(" "), inside) if not c)
            parts[self.block_page[b]].append(text)
        return ["\n\n".join(x) for x in parts], by_tag, by_both, by_run


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", votes: bool = True) -> DataFrame:
    """``id_col, url_col, text, n_chars`` of every page, and how many blocks or tokens each vote removed: ``tag_blocks``,
    ``tag_and_run_blocks`` (of those, the ones that repeats cover as well), ``run_tokens``. Without ``votes`` the host
    has none: only the elements decide."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import LongType, StringType, StructField, StructType

    spark = pages.sparkSession
    plain = pages.select(F.col(id_col).alias("_id"), F.col(url_col).alias("_url"), F.col(html_col).alias("_html"), F.monotonically_increasing_id().alias("_row"))
    kinds = "_key bigint, _kinds array<tinyint>, _texts array<string>"

    def cut(html):
        pages_ = [blocks(h) for h in html]
        return [[text_key(p) for p in pages_], [[k for k, _ in p] for p in pages_], [[t for _, t in p] for p in pages_]]

    parsed = per_batch(plain, "_html", ["_id", "_url", "_row"], kinds, cut)
    host = F.coalesce(F.lower(F.regexp_extract(F.col("_url"), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1)), F.lit(""))
    size = F.coalesce(F.octet_length("_html"), F.lit(0)).cast("long")
    sized = plain.select(host.alias("_host"), size.alias("_bytes")).groupBy("_host").agg(F.count(F.lit(1)).alias("_pages"), F.sum("_bytes").alias("_bytes"))
    chunks = F.greatest(F.lit(1), F.ceil(F.col("_pages") / CHUNK_PAGES), F.ceil(F.col("_bytes") / CHUNK_BYTES)).cast("long")
    hosts = materialize(sized.select("_host", "_pages", "_bytes", chunks.alias("_chunks")), "hosts")
    total = hosts.agg(F.sum("_bytes"), F.count(F.when(F.col("_chunks") > 1, 1))).first()
    large = hosts.filter("_chunks > 1").select("_host", "_chunks")
    if total[1] <= BROADCAST_HOSTS:
        large = F.broadcast(large)
    parts = max(spark.sparkContext.defaultParallelism, -(-(total[0] or 0) // PART_BYTES))
    n_chunks = F.coalesce("_chunks", F.lit(1))
    dealt = parsed.withColumn("_host", host).join(large, "_host", "left")
    # equal pages differ in their row number
    dealt = dealt.select("_id", "_url", "_key", "_kinds", "_texts", "_host", n_chunks.cast("long").alias("_chunks"), F.pmod(F.xxhash64("_id", "_url", "_row"), n_chunks).alias("_chunk"))
    dealt = dealt.repartition(parts, "_host", "_chunk")

    extra = [StructField("text", StringType()), *[StructField(c, LongType()) for c in ("n_chars", "tag_blocks", "tag_and_run_blocks", "run_tokens")]]
    schema = StructType([pages.schema[id_col], pages.schema[url_col], *extra])
    arrow = to_arrow_schema(schema)
    seen = StructType.fromDDL("_host string, _chunk bigint, _chunks bigint, _zone int, _run bigint, _key bigint")
    seen_arrow = to_arrow_schema(seen)
    held_by = StructType.fromDDL("_host string, _run bigint, _n bigint")
    held_arrow = to_arrow_schema(held_by)

    def streams_of(chunk: pa.Table) -> Streams:
        kinds, texts = (chunk.column(c).combine_chunks() for c in ("_kinds", "_texts"))
        return Streams(kinds.flatten().to_numpy(), texts.flatten(), pc.list_value_length(kinds).to_numpy())

    def of_host(chunk: pa.Table, columns: list, to: pa.Schema) -> pa.Table:
        n = len(columns[-1])
        named = [pa.array([chunk.column(c)[0].as_py()] * n, to.field(c).type) for c in ("_host", "_chunk", "_chunks") if c in to.names]
        return pa.Table.from_arrays([*named, *[pa.array(c, f.type) for c, f in zip(columns, list(to)[len(named) :])]], schema=to)

    def count(chunk: pa.Table) -> pa.Table:
        keys = chunk.column("_key").to_numpy()
        outer, inner = streams_of(chunk).seen(keys, settled=chunk.column("_chunks")[0].as_py() == 1)
        zone = np.repeat([OUTER, INNER], [len(outer[0]), len(inner[0])])
        return of_host(chunk, [zone, np.concatenate([outer[0], inner[0]]), np.concatenate([outer[1], inner[1]])], seen_arrow)

    def recount(chunk: pa.Table, wanted: pa.Table) -> pa.Table:
        if not chunk.num_rows or not wanted.num_rows:
            return held_arrow.empty_table()
        return of_host(chunk, list(streams_of(chunk).holders(wanted.column("_run").to_numpy())), held_arrow)

    def strip(chunk: pa.Table, known: pa.Table) -> pa.Table:
        if not chunk.num_rows:
            return arrow.empty_table()
        held = streams_of(chunk)
        zone, run = known.column("_zone").to_numpy(), known.column("_run").to_numpy()
        texts, *counts = held.texts(held.covered_by(run[zone == OUTER], run[zone == INNER]))
        made = [texts, [len(t) for t in texts], *counts]
        ids = [chunk.column(c).cast(arrow.field(i).type) for i, c in enumerate(("_id", "_url"))]
        return pa.Table.from_arrays([*ids, *[pa.array(c, f.type) for c, f in zip(made, list(arrow)[2:])]], schema=arrow)

    each = ["_host", "_chunk"]
    # All uses of the dealt pages read one exchange, and so do all uses of the runs.
    runs = dealt.groupBy(*each).applyInArrow(count, seen).repartition(parts, "_host", "_run")
    met = runs.groupBy("_host", "_run", "_zone").agg(
        F.collect_set(F.when(F.col("_zone") == OUTER, F.col("_key"))).alias("_keys"), F.collect_set("_chunk").alias("_in"), F.max("_chunks").alias("_chunks")
    )
    met = met.filter((F.col("_zone") == INNER) | (F.size("_keys") >= MIN_PAGES))
    everywhere = F.sequence(F.lit(0).cast("long"), F.col("_chunks") - 1)
    met = met.join(hosts.select("_host", "_pages"), "_host").filter((F.col("_zone") == OUTER) | (F.col("_pages") >= TEMPLATE_PAGES))
    met = met.select("_host", F.explode(F.when(F.col("_zone") == INNER, everywhere).otherwise(F.col("_in"))).alias("_chunk"), "_zone", "_run", "_pages")
    # passed through whole, so that no use of it is planned with a filter or fewer columns below the exchange of the runs
    met = met.mapInArrow(lambda batches: batches, met.schema)
    asked = met.filter(F.col("_zone") == INNER)
    counted = dealt.groupBy(*each).cogroup(asked.groupBy(*each)).applyInArrow(recount, held_by)
    common = counted.groupBy("_host", "_run").agg(F.sum("_n").alias("_n"))
    template = asked.join(common, ["_host", "_run"]).filter(F.col("_n") >= TEMPLATE_SHARE * F.col("_pages"))
    named = ["_host", "_chunk", "_zone", "_run"]
    known = met.filter(F.col("_zone") == OUTER).select(named).unionByName(template.select(named))
    if not votes:
        known = known.limit(0)
    return dealt.groupBy(*each).cogroup(known.groupBy(*each)).applyInArrow(strip, schema)
