"""Near-duplicate documents by order-aware min-hashing, verified by banded alignment.

The k-mers are shingles of five words, labelled with their occurrence number in
the document. Each sketch takes the least k-mers under its own hash and keeps them in
text order: an edit-sensitive key (``Sketcher.keys``). Texts of ``LONG_FROM`` k-mers and
more have 30 sketches of 5 k-mers, those of ``SHORT_TO`` and less 18 of 3, those in
between both, so any two texts that may be alike have a kind in common. One equal key
makes a candidate. A pair whose alignment has m of u k-mers in common is missed with
(1 - C(m, 5) / C(u, 5)) ** 30, or the same with 3 and 18: at similarity 0.8 1 in 100,000 of
long texts, 1 in 10,000 of short ones (4 of 5). Texts that share a passage only, a fifth of
both, meet with 1 in 100.

``moved`` (off by default) also takes copies whose passages stand in another order or
number: candidates then share the picks as sets (``Sketcher.sets``), with and without
labels, and a pair passes by the plain Jaccard similarity of its shingles, too.

Equal word sequences are one class at once, whatever their number; only one
representative of each goes on. In a bucket of equal sketches nobody meets
everybody: each member first meets a few leaders (the least and greatest id, one by a
hash, and the hub, the member whose sketches are shared most). Who leads is ranked
alike in all buckets, and a document takes each leader of its buckets once. Numbers
of shingles that rule a pair out are not compared. Buckets that still hold several
components are then compared in full. Those of at most ``SMALL`` members: pair by pair.
Larger ones: after further stars, as long as these find links, the members outside a
bucket's most frequent component meet all others, in groups of two blocks of members each;
no row is made of a pair that isn't a link, and a pair is compared in one bucket only.
Groups of thousands of copies stay linear, as they are one component by then; the
comparisons in a large bucket of mutually unlike members are as many as its pairs, so no
link depends on who leads. Candidates are verified whole: the matched k-mers inside a
diagonal band are chained in order (a longest increasing chain), and matched / (all -
matched) must reach ``SIMILARITY``. Classes are the connected components.

Defined results: null or empty texts and texts without words are equal to one
another only if their trimmed texts are equal (null counts as empty); a text of
fewer than five words is one shingle; repeated rows come back each, with the same
class; of unlike texts with one id each has the class of its equals, and as candidates
they count as one document; rows with a null id come back with a null class; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.llm import wordarrays
from dyadic.llm.common import fresh_folder, map_blocks, remove_folder, tidy, utf8_buffer, written

SHINGLE = 5
SIMILARITY = 0.8
#: (k-mers of a sketch, sketches) of long and of short texts, and where both have a text's.
LONG, SHORT = (5, 30), (3, 18)
LONG_FROM, SHORT_TO = 13, 19
BLOCK_BYTES = 1 << 20
#: Buckets of at most so many members are compared in full, if the stars leave them in several components.
SMALL = 24
#: Members of a block of a larger bucket.
BLOCK_MEMBERS = 256
#: Further stars go on while so many of the compared pairs are links.
STAR_SHARE = 0.05
#: Ids that are broadcast to find the candidates' texts again; beyond it the join is shuffled.
FILTER_ROWS = 2_000_000
_ODD = np.uint64(0x9E3779B97F4A7C15)


def shingles(words: np.ndarray, size: int = SHINGLE) -> np.ndarray:
    """Hashes of all runs of ``size`` words; of all words if they are fewer."""
    words = words.astype(np.uint64)
    if not len(words):
        return words
    size = min(size, len(words))
    out = np.zeros(len(words) - size + 1, np.uint64)
    for k in range(size):
        out = (out * np.uint64(0xD6E8FEB86659FD93)) ^ wordarrays.mixed(words[k : k + len(out)] + np.uint64(1))
    return wordarrays.mixed(out)


def labelled(hashes: np.ndarray) -> np.ndarray:
    """Each hash with its occurrence number (the first stays as it is)."""
    turn = np.argsort(hashes, kind="stable")
    ordered = hashes[turn]
    new = np.ones(len(hashes), bool)
    new[1:] = ordered[1:] != ordered[:-1]
    if new.all():
        return hashes
    place = np.arange(len(hashes))
    nth = place - np.maximum.accumulate(np.where(new, place, 0))
    out = hashes.copy()
    again = nth > 0
    out[turn[again]] = wordarrays.mixed(ordered[again] + nth[again].astype(np.uint64) * _ODD)
    return out


class Sketcher:
    """Order min-hash sketches: band keys of a document's labelled k-mers."""

    def __init__(self, picks: int, bands: int, seed: int = 1):
        self.factors = wordarrays.mixed(np.arange(1, bands + 1, dtype=np.uint64) + np.uint64(seed * 1000 * picks)) | np.uint64(1)
        self.salt = wordarrays.mixed(self.factors)
        self.picks = picks

    def _least(self, kmers: np.ndarray) -> np.ndarray:
        """Places of the least k-mers of each band, a few bands at a time where the text is long."""
        n = min(self.picks, len(kmers))
        if n == len(kmers):
            return np.tile(np.arange(n), (len(self.factors), 1))
        step = max(1, (1 << 20) // len(kmers))
        return np.concatenate([np.argpartition(kmers[None, :] * some[:, None], n - 1, axis=1)[:, :n] for some in np.split(self.factors, range(step, len(self.factors), step))])

    def _folded(self, columns: np.ndarray) -> np.ndarray:
        out = self.salt.copy()
        for k in range(columns.shape[1]):
            out = wordarrays.mixed(out * np.uint64(0xD6E8FEB86659FD93) + columns[:, k])
        return out.view(np.int64)

    def keys(self, kmers: np.ndarray) -> np.ndarray:
        """Keys of the least k-mers of each band in text order."""
        return self._folded(kmers[np.sort(self._least(kmers), axis=1)])

    def sets(self, kmers: np.ndarray) -> np.ndarray:
        """Keys of the least k-mers of each band as sets: equal wherever the ordered keys are."""
        return self._folded(np.sort(kmers[self._least(kmers)] * self.factors[:, None], axis=1))


def sketchers() -> list[tuple[Sketcher, int, int]]:
    """The two kinds of sketches, with the numbers of k-mers that have them."""
    return [(Sketcher(*LONG), LONG_FROM, 1 << 62), (Sketcher(*SHORT), 1, SHORT_TO)]


def candidate_keys(kinds: list[tuple[Sketcher, int, int]], words: np.ndarray, moved: bool = False) -> tuple[np.ndarray, int, int]:
    """A text's bucket keys, and its numbers of shingles and of different ones."""
    plain = shingles(words)
    marked = labelled(plain)
    if not moved:
        return np.concatenate([k.keys(marked) for k, low, high in kinds if low <= len(marked) <= high]), len(plain), len(plain)
    single = plain if marked is plain else np.unique(plain)
    keys = [k.sets(x) for x in ([plain] if marked is plain else [marked, single]) for k, low, high in kinds if low <= len(x) <= high]
    return np.unique(np.concatenate(keys)), len(plain), len(single)


def increasing_chain(values: list[int]) -> int:
    """Length of the longest increasing subsequence."""
    tails: list[int] = []
    for v in values:
        at = bisect_left(tails, v)
        if at == len(tails):
            tails.append(v)
        else:
            tails[at] = v
    return len(tails)


def similarity(a: np.ndarray, b: np.ndarray, least: float = SIMILARITY, moved: bool = False) -> float:
    """Aligned similarity of two word sequences, or 0 where it can't reach ``least``; with ``moved`` at least their Jaccard similarity."""
    x, y = labelled(shingles(a)), labelled(shingles(b))
    if not len(x) or not len(y):
        return 0.0
    if min(len(x), len(y)) < least * max(len(x), len(y)):
        aligned = 0.0
    else:
        _, i, j = np.intersect1d(x, y, assume_unique=True, return_indices=True)
        aligned = len(i) / (len(x) + len(y) - len(i))
        if aligned >= least:
            turn = np.argsort(i)
            i, j = i[turn], j[turn]
            # k-mers out of the band can't be in an alignment that reaches the limit
            width = int((1 - least) * max(len(x), len(y))) + 1
            j = j[np.abs(i - j) <= width]
            m = len(j) if (np.diff(j) > 0).all() else increasing_chain(j.tolist())
            aligned = m / (len(x) + len(y) - m)
    if aligned >= least or not moved:
        return aligned if aligned >= least else 0.0
    x, y = np.unique(shingles(a)), np.unique(shingles(b))
    common = len(np.intersect1d(x, y, assume_unique=True))
    return max(aligned, common / (len(x) + len(y) - common))


def sketch_documents(docs: DataFrame, moved: bool = False) -> DataFrame:
    """(doc_id, n_words, k1, k2, n_all, n_set, bands): the 128-bit key of the word sequence, the numbers of shingles and of different ones, and the bucket keys."""
    schema = "doc_id bigint, n_words bigint, k1 bigint, k2 bigint, n_all bigint, n_set bigint, bands array<bigint>"

    def make():
        kinds = sketchers()

        def work(block):
            raw, offsets = utf8_buffer(block.column(1))
            starts, ends, hashes, before = wordarrays.words(raw, offsets)
            n = np.diff(before)
            second = wordarrays.mixed(hashes + _ODD)
            k1 = wordarrays.span_hashes(hashes, before[:-1], before[1:])
            k2 = wordarrays.span_hashes(second, before[:-1], before[1:])
            small = (hashes & np.uint64(0xFFFFFFFF)).astype("<u4")
            bands, sizes = [], []
            n_all, n_set = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
            for d, (lo, hi) in enumerate(zip(before[:-1].tolist(), before[1:].tolist(), strict=True)):
                if lo == hi:  # no words: the key is of the text itself
                    text = raw[offsets[d] : offsets[d + 1]].tobytes().strip()
                    code = np.frombuffer(text, np.uint8).astype(np.uint64) + np.uint64(1)
                    both = wordarrays.span_hashes(np.concatenate([code, code * _ODD]), np.array([0, len(code)]), np.array([len(code), 2 * len(code)]))
                    k1[d], k2[d] = both
                    sizes.append(0)
                    continue
                keys, n_all[d], n_set[d] = candidate_keys(kinds, small[lo:hi], moved)
                bands.append(keys)
                sizes.append(len(keys))
            listed = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]), pa.int32()), pa.array(np.concatenate(bands) if bands else np.zeros(0, np.int64), pa.int64()))
            return pa.RecordBatch.from_arrays([block.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(k1.view(np.int64)), pa.array(k2.view(np.int64)), pa.array(n_all), pa.array(n_set), listed], ["doc_id", "n_words", "k1", "k2", "n_all", "n_set", "bands"])

        return work

    return map_blocks(docs.where(F.col("doc_id").isNotNull()), ["doc_id", "text"], schema, make, max_bytes=BLOCK_BYTES)


def merge_labels(labels: DataFrame, edges: DataFrame, folder: str) -> DataFrame:
    """Labels (node, label) after the edges (a, b) join their nodes' components; ``labels`` has every node of the edges.

    Nodes hook to the neighbour of least hash, or stay if their own is less, and go one jump
    on; then the edges are contracted. The hash differs by round, so the edges
    that remain shrink by a constant factor in expectation, in chains of rising ids too.
    A label is some node of its component.
    """
    if edges.isEmpty():
        return labels

    def contracted(left: DataFrame, step: DataFrame) -> DataFrame:
        for end in ("a", "b"):
            left = left.join(step.select(F.col("node").alias(end), F.col("label").alias("to")), end).drop(end).withColumnRenamed("to", end)
        return left.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()

    left = written(contracted(edges.select("a", "b"), labels), f"{folder}/left-0")
    turn = 0
    while not left.isEmpty():
        ranked = lambda c: F.struct(F.xxhash64(F.lit(turn), c).alias("rank"), F.col(c).alias("to"))  # noqa: E731, B023
        ends = F.array(F.struct(F.col("a").alias("node"), ranked("b").alias("other")), F.struct(F.col("b").alias("node"), ranked("a").alias("other")))
        least = left.select(F.inline(ends)).groupBy("node").agg(F.min("other").alias("other"))
        near = written(least.select("node", F.least("other", ranked("node"))["to"].alias("label")), f"{folder}/near-{turn}")
        far = near.select(F.col("node").alias("label"), F.col("label").alias("far"))
        hop = written(near.join(far, "label").select("node", F.col("far").alias("label")), f"{folder}/hop-{turn}")
        step = hop.select(F.col("node").alias("label"), F.col("label").alias("to"))
        labels = written(labels.join(step, "label", "left").select("node", F.coalesce("to", "label").alias("label")), f"{folder}/labels-{turn}")
        turn += 1
        left = written(contracted(left, hop), f"{folder}/left-{turn}")
    return labels


def components(edges: DataFrame) -> DataFrame:
    """(node, label) of all nodes of the edges (a, b): label is the least node of the component."""
    folder = fresh_folder(edges.sparkSession, "components")
    edges = written(edges.select("a", "b"), f"{folder}/edges")
    nodes = edges.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    alone = written(nodes.select("node", F.col("node").alias("label")), f"{folder}/alone")
    return _least(merge_labels(alone, edges, folder))


def _least(labels: DataFrame) -> DataFrame:
    """The same components labelled by their least node."""
    low = labels.groupBy("label").agg(F.min("node").alias("low"))
    return labels.join(low, "label").select("node", F.col("low").alias("label"))


def _verified(pairs: DataFrame, words: DataFrame, moved: bool) -> DataFrame:
    """The pairs (a, b) whose similarity reaches the limit."""
    left = words.select(F.col("doc_id").alias("a"), F.col("words").alias("words_a"))
    right = words.select(F.col("doc_id").alias("b"), F.col("words").alias("words_b"))
    both = pairs.join(right, "b").join(left, "a").select("a", "b", "words_a", "words_b")

    def run(batches):
        for batch in batches:
            a, b, x, y = (batch.column(k) for k in range(4))
            near = [similarity(np.frombuffer(p.as_buffer(), "<u4"), np.frombuffer(q.as_buffer(), "<u4"), SIMILARITY, moved) >= SIMILARITY for p, q in zip(x, y, strict=True)]
            mask = pa.array(near, pa.bool_())
            yield pa.RecordBatch.from_arrays([a.filter(mask), b.filter(mask)], ["a", "b"])

    return both.mapInArrow(run, "a bigint, b bigint")


def _words(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(doc_id, words) of the wanted documents: read again from the texts, by a broadcast filter behind a check of its size."""
    few = wanted.limit(FILTER_ROWS + 1).count() <= FILTER_ROWS
    some = docs.select("doc_id", "text").join(F.broadcast(wanted) if few else wanted, "doc_id", "left_semi")

    def make():
        def work(block):
            raw, offsets = utf8_buffer(block.column(1))
            _, _, hashes, before = wordarrays.words(raw, offsets)
            small = (hashes & np.uint64(0xFFFFFFFF)).astype("<u4")
            binary = pa.Array.from_buffers(pa.binary(), len(before) - 1, [None, pa.py_buffer((before * 4).astype(np.int32).tobytes()), pa.py_buffer(small.tobytes())])
            return pa.RecordBatch.from_arrays([block.column(0).cast(pa.int64()), binary], ["doc_id", "words"])

        return work

    return map_blocks(some, ["doc_id", "text"], "doc_id bigint, words binary", make, max_bytes=BLOCK_BYTES)


def _possible(all_a: Column, set_a: Column, all_b: Column, set_b: Column) -> Column:
    """Whether two texts' numbers of shingles leave room for the limit: common / all is at most least / greatest.

    Without ``moved`` both numbers of a text are that of all its shingles.
    """
    return (F.least(all_a, all_b) >= SIMILARITY * F.greatest(all_a, all_b)) | (F.least(set_a, set_b) >= SIMILARITY * F.greatest(set_a, set_b))


def _star(inside: DataFrame, turn: int) -> DataFrame:
    """(a, b): each document with the leaders of its buckets, if their sizes allow it; ``inside`` has doc_id, key, size, shared, label, n_all, n_set."""
    one = F.struct("doc_id", "label", "n_all", "n_set")
    any_id = lambda k: F.xxhash64(F.lit(4 * turn + k), "doc_id")
    if turn == 0:
        chosen = [F.min_by(one, "doc_id"), F.max_by(one, "doc_id"), F.max_by(one, F.struct("shared", -F.col("doc_id"))), F.min_by(one, any_id(0))]
    else:
        chosen = [F.min_by(one, any_id(k)) for k in range(4)]
    leaders = inside.groupBy(F.col("key").alias("bucket")).agg(F.array_distinct(F.array(*chosen)).alias("leaders"), (F.mode("label") if turn else F.min("label")).alias("major"), F.min("label").alias("low"), F.max("label").alias("high")).where("low < high")
    met = F.filter("leaders", lambda x: (x["doc_id"] != F.col("doc_id")) & (x["label"] != F.col("label")) & _possible(x["n_all"], x["n_set"], F.col("n_all"), F.col("n_set")))
    here = F.col("key") == F.col("bucket")
    if turn:  # a bucket's most frequent component has met leaders already
        here = here & (F.col("label") != F.col("major"))
    # At most four a bucket, and the same ones in most: gathered by document before any row is made of them.
    led = inside.join(leaders, here).select("doc_id", F.transform(met, lambda x: x["doc_id"]).alias("lead")).where(F.size("lead") > 0)
    pairs = led.groupBy("doc_id").agg(F.array_distinct(F.flatten(F.collect_set("lead"))).alias("lead")).select("doc_id", F.explode("lead").alias("lead"))
    return pairs.select(F.least("doc_id", "lead").alias("a"), F.greatest("doc_id", "lead").alias("b"))


def _small(inside: DataFrame) -> DataFrame:
    """(a, b): all pairs of different components in buckets of at most ``SMALL`` members: a fixed number a member."""
    one = F.struct("doc_id", "label", "n_all", "n_set")
    lists = inside.groupBy("key").agg(F.sort_array(F.collect_list(one)).alias("all"))
    other = lambda x: F.transform(F.filter("all", lambda y: (y["doc_id"] > x["doc_id"]) & (y["label"] != x["label"]) & _possible(x["n_all"], x["n_set"], y["n_all"], y["n_set"])), lambda y: F.struct(x["doc_id"].alias("a"), y["doc_id"].alias("b")))
    return lists.select(F.inline(F.flatten(F.transform("all", other))))


def _met_blocks(some: DataFrame) -> DataFrame:
    """(key, i, j, side, doc_id, label, n_all, n_set, keys): the members of larger buckets, once for each two blocks they are compared in.

    Members of a bucket's most frequent component lie in blocks behind those of the others, and meet only these.
    """
    major = some.groupBy("key").agg(F.mode("label").alias("major"), F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("key", "major")
    told = some.join(major, "key").withColumn("minor", F.col("label") != F.col("major"))
    sizes = told.groupBy("key").agg(F.count_if("minor").alias("few"), F.count_if(~F.col("minor")).alias("many"))
    count = lambda c: F.ceil(F.col(c) / BLOCK_MEMBERS)
    keys = told.groupBy("doc_id").agg(F.collect_set("key").alias("keys"))
    told = told.join(sizes, "key").join(keys, "doc_id").withColumn("own", F.pmod(F.xxhash64("doc_id"), F.when(F.col("minor"), count("few")).otherwise(count("many"))) + F.when(F.col("minor"), 0).otherwise(count("few")))
    others = F.sequence(F.lit(0).cast("long"), F.when(F.col("minor"), count("few") + count("many")).otherwise(count("few")) - 1)
    spread = told.withColumn("other", F.explode(others))
    return spread.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "doc_id", "label", "n_all", "n_set", "keys")


def block_links(key: int, left: dict, right: dict, same: bool, moved: bool) -> list[tuple[int, int]]:
    """Links (a, b) between the members of two blocks (or inside one) of a bucket that belong to different components.

    A pair counts in the least of the buckets that it has in common; numbers of common labelled k-mers are found for
    a whole block at once, and only pairs that they leave room for are aligned.
    """
    out, at = [], np.cumsum([0, *map(len, right["kmers"])])
    every = np.concatenate(right["kmers"])
    owner = np.repeat(np.arange(len(right["kmers"])), np.diff(at))
    for i, words in enumerate(left["words"]):
        may = right["label"] != left["label"][i]
        if same:
            may &= right["doc_id"] > left["doc_id"][i]
        n, m = left["n_all"][i], right["n_all"]
        fits = np.minimum(n, m) >= SIMILARITY * np.maximum(n, m)
        if moved:
            p, q = left["n_set"][i], right["n_set"]
            fits |= np.minimum(p, q) >= SIMILARITY * np.maximum(p, q)
        may &= fits
        if not may.any():
            continue
        lower = left["keys"][i][left["keys"][i] < key]
        if len(lower):
            may &= ~np.isin(right["keys"], lower).any(axis=1)
        if not moved and may.any():
            common = np.bincount(owner[np.isin(every, left["kmers"][i])], minlength=len(m))
            may &= common >= SIMILARITY * (n + m - common)
        for k in np.flatnonzero(may).tolist():
            if similarity(words, right["words"][k], SIMILARITY, moved) >= SIMILARITY:
                out.append((int(left["doc_id"][i]), int(right["doc_id"][k])))
    return out


def _large(inside: DataFrame, words: DataFrame, moved: bool) -> DataFrame:
    """(a, b): all links between different components in the larger buckets."""
    rows = _met_blocks(inside).join(words, "doc_id")

    def run(key, table):
        bucket, i, j = (x.as_py() for x in key)
        columns = {c: table.column(c).to_numpy() for c in ("own", "doc_id", "label", "n_all", "n_set")}
        lists = table.column("keys").to_pylist()
        keys = np.full((len(lists), max(map(len, lists))), np.iinfo(np.int64).max)
        for k, x in enumerate(lists):
            keys[k, : len(x)] = x
        texts = [np.frombuffer(x.as_buffer(), "<u4") for x in table.column("words")]
        kmers = [np.sort(labelled(shingles(x))) for x in texts]

        def side(block: int) -> dict:
            mine = np.flatnonzero(columns["own"] == block)
            return {c: x[mine] for c, x in columns.items()} | {"keys": keys[mine], "words": [texts[k] for k in mine], "kmers": [kmers[k] for k in mine]}

        left = side(i)
        right = left if i == j else side(j)
        found = block_links(bucket, left, right, i == j, moved) if len(left["words"]) and len(right["words"]) else []
        return pa.table({"a": pa.array([min(p) for p in found], pa.int64()), "b": pa.array([max(p) for p in found], pa.int64())})

    return rows.groupBy("key", "i", "j").applyInArrow(run, "a bigint, b bigint").distinct()


def near_duplicates(docs: DataFrame, moved: bool = False) -> DataFrame:
    """(doc_id, class_id, n_words) of every row with an id: the class is its least document id."""
    spark = docs.sparkSession
    folder = fresh_folder(spark, "sketches")
    sketch = written(sketch_documents(docs, moved), f"{folder}/all")
    same = ["k1", "k2", "n_words"]
    reps = sketch.groupBy(*same).agg(F.min("doc_id").alias("rep"), *(F.first(c).alias(c) for c in ("n_all", "n_set", "bands")))
    member = sketch.select("doc_id", *same).join(reps.select(*same, "rep"), same).select("doc_id", "n_words", "rep")
    chosen = reps.where(F.size("bands") > 0).select(F.col("rep").alias("doc_id"), "n_all", "n_set", "bands")
    spread = chosen.select("doc_id", "n_all", "n_set", F.explode("bands").alias("key"))
    sizes = spread.groupBy("key").agg(F.count("*").alias("size"))
    met = written(spread.join(sizes, "key").where("size > 1"), f"{folder}/met")
    popular = met.groupBy("doc_id").agg(F.sum("size").alias("shared"))
    buckets = written(met.join(popular, "doc_id"), f"{folder}/buckets")
    labels = written(buckets.select(F.col("doc_id").alias("node")).distinct().withColumn("label", F.col("node")), f"{folder}/alone")
    words = written(_words(docs, labels.select(F.col("node").alias("doc_id"))).distinct(), f"{folder}/words")
    tested: list[str] = []

    def members(where: str = "true") -> DataFrame:
        return buckets.where(where).join(labels.withColumnRenamed("node", "doc_id"), "doc_id")

    def linked(turn: int, links: DataFrame) -> int:
        nonlocal labels
        links = written(links, f"{folder}/links-{turn}")
        n = links.count()
        if n:
            labels = merge_labels(labels, links, f"{folder}/round-{turn}")
        tidy(spark)  # a round is many small jobs
        return n

    def compared(turn: int, pairs: DataFrame) -> tuple[int, int]:
        """Numbers of pairs that were not compared before, and of links among them."""
        pairs = pairs.distinct()
        if tested:
            pairs = pairs.join(spark.read.parquet(*tested), ["a", "b"], "left_anti")
        pairs = written(pairs, f"{folder}/tested-{turn}")
        tested.append(f"{folder}/tested-{turn}")
        return pairs.count(), linked(turn, _verified(pairs, words, moved))

    large = f"size > {SMALL}"
    compared(0, _star(members(), 0))
    compared(1, _small(members(f"NOT {large}")))
    turn = 2
    while True:
        pairs, links = compared(turn, _star(members(large), turn))
        turn += 1
        if links <= STAR_SHARE * pairs:
            break
    linked(turn, _large(members(large), words, moved))
    label = _least(labels).select(F.col("node").alias("rep"), "label")
    classes = member.join(label, "rep", "left").select("doc_id", F.coalesce("label", "rep").alias("class_id"), "n_words")
    out = written(classes, fresh_folder(spark, "classes"))
    remove_folder(spark, folder)
    return out


def keep_one(docs: DataFrame, moved: bool = False) -> DataFrame:
    """The rows of ``docs`` without near duplicates: of each class the least id stays. Rows without an id stay.

    Of repeated rows (equal id and text) one stays; unlike texts of an id that stays all stay.
    """
    kept = near_duplicates(docs, moved).where("doc_id = class_id").groupBy("doc_id").agg(F.count("*").alias("n"))
    of = lambda some: docs.join(some.select("doc_id"), "doc_id", "left_semi").select(*docs.columns)
    rest = docs.where(F.col("doc_id").isNull())
    return of(kept.where("n = 1")).unionByName(of(kept.where("n > 1")).dropDuplicates(["doc_id", "text"])).unionByName(rest)
