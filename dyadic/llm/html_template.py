"""Main text of web pages by deducing each host's template.

Tokens are tags with their class, id and nearest structural container; a closing tag is
the token of the element that it closes. The occurrence vector of a token over a host's
pages is kept as two weighted sums, which add up across tasks, so equal vectors are found
by equal sums, whatever the number of pages. Tokens that stand at most once on a page and
have equal vectors form a class: those on every page are the frame, the others (a second
layout, an optional box) nest in its slots. A second pass checks that a class's tokens
come in one order on all pages (those that don't leave it) and that a nested class lies in
one slot of the frame (else it goes), and measures each slot, the text behind a token of
the template: text, linked text, and whether it varies.

The slots decide what content is, by evidence that is added up: varying text speaks for a
slot, the same text on three pages and more against it, mostly linked text against it, and
standing inside the section (article, main or section) of the slot with the most varying text
for it, outside against it. Pages without that section go by the rest. The fixed lists
of elements and words count against a slot, break ties, and rule on elements that are too
rare to be tokens of the template. Texts of content slots are taken block by block.

Templates travel to the pages by a broadcast join while all of them together have at most
``TEMPLATE_BYTES``, else by a shuffled join on the host, hot hosts cut into slices.

Defined results: null or empty html has an empty text; a page whose host has no other page
has its own template; a page without text in content slots gives the blocks of article or
main, or else all blocks, outside excluded elements; pages with a null url share the host
''; repeated rows come back each; other columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import html as entities
import json
import re
import zlib
from bisect import bisect_left
from collections import defaultdict
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadic.llm.common import checkpointed, row_blocks

TEMPLATE_BYTES = 8 << 20
BLOCK_BYTES = 4 << 20
#: A token of a nested class stands on at least this share of its host's pages, and on two.
NESTED_SHARE = 0.01
#: Hosts with more pages than one of so many slices of an average partition are cut, where templates are shuffled.
SLICES_A_PARTITION = 4

# Elements by what they do in a page.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp".split())
EXCLUDED = frozenset("head script style title noscript template iframe nav header footer aside form button select option textarea menu dialog svg canvas object audio video".split())
SECTIONS = frozenset("article main section".split())
IMPLIED = frozenset("p li dt dd tr td th option".split())
CONTAINERS = frozenset("html head body nav header footer aside article main section form".split())
BLOCKS = frozenset("address article aside blockquote body caption center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
EXCLUDED_WORDS = frozenset("ad ads adv advert advertisement adverts banner breadcrumb breadcrumbs comment comments consent cookie cookies disqus footer header login masthead menu modal nav navbar navigation newsletter notice notices pagination popup promo promotion related reply replies share sharing sidebar signup skip social sponsor sponsored subscribe toolbar widget widgets".split())

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:"[^"]*"|'[^']*'|[^<>"'])*+)(>|(?=<)|\Z|["'][^>]*(?:>|\Z))""", re.S)
_ATTRIBUTE = re.compile(r"""([a-zA-Z_:][-a-zA-Z0-9_:.]*)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""")
_WORDS = re.compile(r"[a-z0-9]+")
TEXT, OPEN, CLOSE, VOIDED = 0, 1, 2, 3


def lex(page: str) -> list[tuple[int, str, str]]:
    """(kind, name, label) of tags with class and id in the label, (TEXT, "", text) of raw texts; comments and raw elements' contents are left out."""
    out: list[tuple[int, str, str]] = []
    at, n = 0, len(page)
    while at < n:
        m = _TOKEN.search(page, at)
        if m is None:
            out.append((TEXT, "", page[at:]))
            break
        if m.start() > at:
            out.append((TEXT, "", page[at : m.start()]))
        at = m.end()
        if m[2] is None:
            continue
        name = m[2].lower()
        if m[1]:
            out.append((CLOSE, name, ""))
            continue
        label = ""
        if m[3] and not m[3].isspace():
            found = {k.lower(): v.strip("\"'").lower() for k, v in _ATTRIBUTE.findall(m[3])}
            label = " ".join(f"{k}={found[k]}" for k in ("class", "id", "role") if k in found)
        if name in VOID or m[3].rstrip().endswith("/"):
            out.append((VOIDED, name, label))
            continue
        out.append((OPEN, name, label))
        if name in RAW:
            end = re.compile(rf"</{name}\s*(?:>|\Z)", re.I).search(page, at)
            out.append((CLOSE, name, ""))
            at = end.end() if end else n
    return out


@lru_cache(1 << 14)
def is_excluded(name: str, label: str) -> bool:
    return name in EXCLUDED or (bool(label) and not EXCLUDED_WORDS.isdisjoint(_WORDS.findall(label)))


class Elements:
    """The open elements of a page: (name, key, excluded, excluded outside the template), and how many there are of a kind."""

    def __init__(self):
        self.stack: list[tuple[str, str, bool, bool]] = []
        self.containers: list[str] = [""]
        self.counts: list[dict[str, int]] = [{}]  # open elements by name since each container
        self.excluded = self.rare = self.linked = self.main = 0

    def _moved(self, entry: tuple[str, str, bool, bool], by: int) -> None:
        name, key, excluded, rare = entry
        self.excluded += by * excluded
        self.rare += by * rare
        self.linked += by * (name == "a")
        self.main += by * (name in ("article", "main") or "role=main" in key)

    def open(self, name: str, key: str, excluded: bool, rare: bool) -> None:
        if name in IMPLIED and self.counts[-1].get(name) and not any(x[0] in BLOCKS and x[0] not in IMPLIED for x in self.stack[self._last(name) :]):
            self.close(name)
        entry = (name, key, excluded, rare)
        self.stack.append(entry)
        self._moved(entry, 1)
        if name in CONTAINERS:
            self.containers.append(name)
            self.counts.append({})
        else:
            self.counts[-1][name] = self.counts[-1].get(name, 0) + 1

    def _last(self, name: str) -> int:
        at = len(self.stack) - 1
        while self.stack[at][0] != name:
            at -= 1
        return at

    def close(self, name: str) -> str | None:
        """The key of the element that a closing tag ends, with all that is open in it; None if there is none. Only a container's end goes beyond a container."""
        if name not in self.containers if name in CONTAINERS else not self.counts[-1].get(name):
            return None
        while True:
            entry = self.stack.pop()
            self._moved(entry, -1)
            if entry[0] in CONTAINERS:
                self.containers.pop()
                self.counts.pop()
            else:
                self.counts[-1][entry[0]] -= 1
            if entry[0] == name:
                return entry[1]


def walk(page: str, places: dict[str, int]):
    """(key, None) of each tag, (None, (slot, text, excluded, rarely excluded, linked, in article or main, block number)) of each text.

    ``places`` are the template's tokens; a slot is the place of the last of them that came before. Excluded are
    texts within excluded elements, rarely excluded those within one that is no token of the template.
    """
    inside = Elements()
    slot, block = -1, 0
    for kind, name, label in lex(page):
        if kind == TEXT:
            yield None, (slot, label, inside.excluded > 0, inside.rare > 0, inside.linked > 0, inside.main > 0, block)
            continue
        if name in BLOCKS:
            block += 1
        if kind == CLOSE:
            ended = inside.close(name)
            key = f"{inside.containers[-1]}/{name}" if ended is None else f"/{ended}"
        else:
            key = f"{inside.containers[-1]} {name} {label}"
            if kind == OPEN:
                excluded = is_excluded(name, label)
                inside.open(name, key, excluded, excluded and key not in places)
        slot = places.get(key, slot)
        yield key, None


def host_of(url: str | None) -> str:
    m = re.match(r"(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/@?#]*@)?([^/:?#]*)", url or "")
    return m[1].lower() if m else ""


def _weights(page_id, page: str) -> tuple[int, int]:
    code = f"{page_id}|{len(page)}".encode()
    return zlib.crc32(code) >> 1, zlib.crc32(code + b"#") >> 1


def token_counts(rows) -> list[tuple]:
    """(host, key, sum1, sum2, support, total, order) of pages: partial sums of the occurrence vectors; key '' counts the pages."""
    sums: dict[tuple[str, str], list] = defaultdict(lambda: [0, 0, 0, 0, 0.0])
    for page_id, url, page in rows:
        host, page = host_of(url), page or ""
        w1, w2 = _weights(page_id, page)
        mine: dict[str, list] = {}
        keys = [key for key, _ in walk(page, {}) if key is not None]
        for i, key in enumerate(keys):
            x = mine.setdefault(key, [0, i / len(keys)])
            x[0] += 1
        mine[""] = [1, 0.0]
        for key, (n, first) in mine.items():
            s = sums[host, key]
            s[0] += w1 * n
            s[1] += w2 * n
            s[2] += 1
            s[3] += n
            s[4] += first
    return [(*k, *v) for k, v in sums.items()]


def deduce(found: list[dict]) -> dict:
    """Tokens that stand once on each of their pages, by classes of equal occurrence vectors: the frame is class 0, the others nest."""
    pages = next((x["support"] for x in found if x["key"] == ""), 0)
    classes: dict[tuple, list] = defaultdict(list)
    for x in found:
        if x["key"] and x["support"] == x["total"]:
            classes[x["support"] < pages, x["sum1"], x["sum2"], x["support"]].append((x["ordinal"] / max(x["support"], 1), x["key"]))
    tokens: list[str] = []
    of: list[int] = []
    at: list[float] = []
    number = 0
    for (nested, _, _, support), keys in sorted(classes.items()):
        if nested and (len(keys) < 2 or support < max(2, NESTED_SHARE * pages)):
            continue
        number += nested
        for place, key in sorted(keys):
            tokens.append(key)
            of.append(number)
            at.append(place)
    return {"pages": pages, "tokens": tokens, "class": of, "at": at}


def out_of_order(seen: list[int]) -> list[int]:
    """The places that a page has out of their order: those outside a longest chain in order."""
    tails, last, back = [], [], {}
    for v in seen:
        k = bisect_left(tails, v)
        if k == len(tails):
            tails.append(v)
            last.append(v)
        else:
            tails[k] = last[k] = v
        back[v] = tails[k - 1] if k else None
    chain, v = set(), last[-1] if last else None
    while v is not None:
        chain.add(v)
        v = back[v]
    return [v for v in seen if v not in chain]


def slot_measures(template: dict, page: str) -> tuple[list[int], dict[int, list[int]], dict[int, int]]:
    """Tokens out of order; of each slot characters, linked, excluded, in article or main, and a sum over its text; each nested class's slots of the frame, as (least, greatest)."""
    places, of = template["places"], template["class"]
    out: dict[int, list[int]] = defaultdict(lambda: [0, 0, 0, 0, 0])
    seen: dict[int, list[int]] = defaultdict(list)
    spans: dict[int, list[int]] = {}
    frame = -1
    for key, found in walk(page, places):
        if key is not None:
            place = places.get(key)
            if place is not None:
                seen[of[place]].append(place)
                if of[place] == 0:
                    frame = place
                else:
                    span = spans.setdefault(of[place], [frame, frame])
                    span[0], span[1] = min(span[0], frame), max(span[1], frame)
            continue
        slot, text, excluded, _, linked, main, _ = found
        n = len(text.strip())
        if n:
            x = out[slot]
            x[0] += n
            x[1] += n * linked
            x[2] += n * excluded
            x[3] += n * main
            x[4] = (x[4] + zlib.crc32(text.encode())) & 0x7FFFFFFF
    return [v for places in seen.values() for v in out_of_order(places)], out, spans


def _enclosing(template: dict, kept: list[int], slot: int, others: set[int]) -> list[str]:
    """Keys of the template's sections that are open behind a token, outermost first, among the frame, the token's class and ``others``."""
    of, opened = template["class"], []
    classes = {0, of[slot]} | others
    for i in sorted((i for i in kept if of[i] in classes), key=lambda i: (template["at"][i], i)):
        key = template["tokens"][i]
        if key.startswith("/"):
            opened = opened[: opened.index(key[1:])] if key[1:] in opened else opened
        elif key.split(" ")[1:2] and key.split(" ")[1] in SECTIONS:
            opened.append(key)
        if i == slot:
            break
    return opened


def settle(template: dict, slots: dict[int, dict], wrong: set[int], spans: dict[int, tuple[int, int]]) -> dict:
    """The template with the content slots: tokens out of order and classes that lie in several slots are gone, their slots join the one before."""
    gone = {c for c, (low, high) in spans.items() if low != high}
    of, at = template["class"], template["at"]
    kept = [i for i in range(len(of)) if i not in wrong and of[i] not in gone]
    order = sorted(range(len(of)), key=lambda i: (at[i], i))
    standing = set(kept)
    home, last = {-1: -1}, -1
    for i in order:
        last = i if i in standing and of[i] == 0 else last
        home[i] = i if i in standing else last
    sums: dict[int, dict] = {}
    for slot, x in slots.items():
        y = sums.setdefault(home.get(slot, -1), dict.fromkeys(("chars", "linked", "excluded", "main", "pages"), 0) | {"varies": False})
        for k in ("chars", "linked", "excluded", "main"):
            y[k] += x[k]
        y["pages"] = max(y["pages"], x["pages"])
        y["varies"] |= x["low"] != x["high"]
    any_varies = any(x["varies"] for x in sums.values())
    half = lambda x, k: 2 * x[k] >= x["chars"]
    weight = {s: (x["chars"] - x["linked"]) / (10 if half(x, "excluded") else 1) * (x["varies"] or not any_varies) for s, x in sums.items()}
    first = max(sorted(weight), key=weight.get, default=-1)
    around = _enclosing(template, kept, first, set()) if first >= 0 else []
    core = around[-1] if around else None
    with_main = any(x["main"] for x in sums.values())
    content, loose = [], []
    for slot, x in sorted(sums.items()):
        alone = (1 if x["varies"] else -1 if any_varies and x["pages"] >= 3 else 0) - 2 * half(x, "linked") - 2 * half(x, "excluded")
        if slot == first or alone > 0 or (alone == 0 and not half(x, "excluded")):
            loose.append(slot)
        inside = slot >= 0 and core in _enclosing(template, kept, slot, {of[first]})
        score = alone if core is None else alone + (1 if inside else -1)
        if slot == first or score > 0 or (score == 0 and not half(x, "excluded") and (half(x, "main") or not with_main)):
            content.append(slot)
    place = {i: k for k, i in enumerate(kept)} | {-1: -1}
    return {"tokens": [template["tokens"][i] for i in kept], "core": core, "content": [place[s] for s in content], "loose": [place[s] for s in loose]}


def extract(template: dict | None, page: str) -> str:
    """Blocks of the page's content slots; markup gone, references decoded, white space joined."""
    template = template or {"places": {}, "core": None, "content": [], "loose": []}
    texts, has_core = [], template["core"] is None
    for key, found in walk(page, template["places"]):
        if key is None:
            texts.append(found)
        elif key == template["core"]:
            has_core = True
    slots = set(template["content"] if has_core else template["loose"])
    for kept in ([x for x in texts if x[0] in slots and not x[3]], [x for x in texts if x[5] and not x[2]], [x for x in texts if not x[2]]):
        if any(x[1].strip() for x in kept):
            break
    blocks: dict[int, list[str]] = {}
    for x in kept:
        blocks.setdefault(x[6], []).append(x[1])
    lines = (" ".join(entities.unescape("".join(parts)).split()) for parts in blocks.values())
    return "\n".join(line for line in lines if line)


@lru_cache(64)
def read_template(text: str | None) -> dict | None:
    """A template from its JSON, with its tokens' places; a worker keeps the last few."""
    if text is None:
        return None
    template = json.loads(text)
    return template | {"places": {key: i for i, key in enumerate(template["tokens"])}}


def _pages(batches, columns: int):
    for block in row_blocks(batches, "html", BLOCK_BYTES):
        yield block, list(zip(*(block.column(k).to_pylist() for k in range(columns)), strict=True))


def _table(rows: list[tuple], names: list[str], types: list[pa.DataType]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [[] for _ in names]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names)


_LONG, _STR = pa.int64(), pa.string()


def _with_templates(pages: DataFrame, templates: DataFrame) -> DataFrame:
    """Each page's template beside it: by broadcast behind a check of its size; else by host, the pages of hot hosts dealt over slices."""
    size = templates.agg(F.sum(F.length("template")).alias("n")).first()["n"] or 0
    wanted = ["page_id", "url", "html", "template"]
    if size <= TEMPLATE_BYTES:
        return pages.join(F.broadcast(templates.select("host", "template")), "host", "left").select(*wanted)
    parts = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    slice_pages = max(1, (templates.agg(F.sum("pages").alias("n")).first()["n"] or 0) // (SLICES_A_PARTITION * parts))
    hot = templates.where(F.col("pages") > slice_pages).select("host", F.ceil(F.col("pages") / slice_pages).alias("slices"))  # at most four a partition
    dealt = pages.join(F.broadcast(hot), "host", "left").withColumn("slice", F.coalesce(F.pmod(F.xxhash64("page_id"), F.col("slices")), F.lit(0)))
    copies = templates.join(F.broadcast(hot), "host", "left").select("host", "template", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce("slices", F.lit(1)) - 1)).alias("slice"))
    return dealt.join(copies, ["host", "slice"], "left").select(*wanted)


def _hosted(pages: DataFrame) -> DataFrame:
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/@?#]*@)?([^/:?#]*)", 1))
    return pages.select("page_id", "url", "html", host.alias("host"))


def deduce_templates(pages: DataFrame) -> DataFrame:
    """(host, template, pages): template as JSON of tokens, core section, content slots on pages with and without it."""

    def count(batches):
        names = ["host", "key", "sum1", "sum2", "support", "total", "ordinal"]
        types = [_STR, _STR, _LONG, _LONG, _LONG, _LONG, pa.float64()]
        for _, rows in _pages(batches, 3):
            yield _table(token_counts(rows), names, types)

    def build(batches):
        for batch in batches:
            rows = []
            for host, found in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                template = deduce(found)
                rows.append((host, json.dumps(template), template["pages"]))
            yield _table(rows, ["host", "template", "pages"], [_STR, _STR, _LONG])

    def measure(batches):
        """Rows of slots; slot -2 has the tokens out of order, -10 - c the slots of the frame that class c lies in."""
        names = ["host", "slot", "pages", "chars", "linked", "excluded", "main", "low", "high", "wrong"]
        types = [_STR, *[_LONG] * 8, pa.list_(_LONG)]
        for _, rows in _pages(batches, 4):
            sums: dict[tuple[str, int], list] = {}

            def add(host, slot, counts, low, high, wrong=(), sums=sums):
                s = sums.setdefault((host, slot), [0, 0, 0, 0, 0, low, high, set()])
                s[0] += 1
                for k in range(4):
                    s[k + 1] += counts[k]
                s[5], s[6] = min(s[5], low), max(s[6], high)
                s[7] |= set(wrong)

            for _, url, page, template in rows:
                wrong, slots, spans = slot_measures(read_template(template), page or "")
                host = host_of(url)
                add(host, -2, [0] * 4, 0, 0, wrong)
                for slot, x in slots.items():
                    add(host, slot, x, x[4], x[4])
                for c, (low, high) in spans.items():
                    add(host, -10 - c, [0] * 4, low, high)
            yield _table([(*k, *s[:7], sorted(s[7])) for k, s in sums.items()], names, types)

    def close(batches):
        for batch in batches:
            rows = []
            for host, template, pages, slots in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                wrong = {w for x in slots if x["slot"] == -2 for w in x["wrong"]}
                spans = {-10 - x["slot"]: (x["low"], x["high"]) for x in slots if x["slot"] <= -10}
                made = settle(json.loads(template), {x["slot"]: x for x in slots if x["slot"] >= -1}, wrong, spans)
                rows.append((host, json.dumps(made), pages))
            yield _table(rows, ["host", "template", "pages"], [_STR, _STR, _LONG])

    partial = pages.select("page_id", "url", "html").mapInArrow(count, "host string, key string, sum1 bigint, sum2 bigint, support bigint, total bigint, ordinal double")
    tokens = partial.groupBy("host", "key").agg(*(F.sum(c).alias(c) for c in ("sum1", "sum2", "support", "total", "ordinal")))
    listed = tokens.where((F.col("key") == "") | (F.col("support") == F.col("total")))
    n = listed.where("key = ''").select("host", F.col("support").alias("pages"))
    frequent = listed.join(n, "host").where((F.col("support") >= NESTED_SHARE * F.col("pages")) & ((F.col("support") >= 2) | (F.col("pages") == 1)))
    whole = frequent.groupBy("host").agg(F.collect_list(F.struct("key", "sum1", "sum2", "support", "total", "ordinal")).alias("found"))
    first = checkpointed(whole.select("host", "found").mapInArrow(build, "host string, template string, pages bigint"))
    parts = _with_templates(_hosted(pages), first).mapInArrow(measure, "host string, slot bigint, pages bigint, chars bigint, linked bigint, excluded bigint, main bigint, low bigint, high bigint, wrong array<bigint>")
    counted = ("pages", "chars", "linked", "excluded", "main")
    slots = parts.groupBy("host", "slot").agg(*(F.sum(c).alias(c) for c in counted), F.min("low").alias("low"), F.max("high").alias("high"), F.array_distinct(F.flatten(F.collect_set("wrong"))).alias("wrong"))
    measured = slots.groupBy("host").agg(F.collect_list(F.struct("slot", *counted, "low", "high", "wrong")).alias("slots"))
    return checkpointed(first.join(measured, "host").select("host", "template", "pages", "slots").mapInArrow(close, "host string, template string, pages bigint"))


def extract_pages(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""

    def run(batches):
        for block, rows in _pages(batches, 4):
            texts = [extract(read_template(template), page or "") for _, _, page, template in rows]
            yield pa.RecordBatch.from_arrays([block.column(0), block.column(1), pa.array(texts, _STR), pa.array([len(t) for t in texts], _LONG)], ["page_id", "url", "text", "n_chars"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return _with_templates(_hosted(pages), deduce_templates(pages)).mapInArrow(run, f"page_id {kind}, url string, text string, n_chars bigint")
