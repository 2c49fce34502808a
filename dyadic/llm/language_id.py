"""Language ID by interpolated Kneser-Ney character models in sorted hash arrays.

One model per language over lower-cased letters (all else is one space). The
n-grams of all languages share one sorted array of 64-bit hashes with a row of
log-probabilities, a column per language; a second one holds back-off weights of
contexts. A text gets the language of least cross-entropy per character, and is
rejected if that exceeds a limit calibrated on labelled texts that were not fitted.

The models are fitted on a bounded sample of labelled rows: about ``PER_LANGUAGE``
rows of each of at most ``MAX_LANGUAGES`` languages (the most frequent; rarer ones are
not learned, so their texts are rejected or taken for a learned one), chosen by a hash of
the id, leaving out texts of over ``MAX_CHARS``, and at most ``SAMPLE_CHARS`` characters of
all languages together, an equal part of each. Prediction covers whole texts of all rows.

Defined results: null text or text without a letter is ``und`` with score 0 and
rejected; ties go to the language first in alphabetical order; without any
labelled row all texts are ``und``; repeated rows come back each; rows with a
null id count as not held out but are never learned from; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dyadic.llm import wordarrays
from dyadic.llm.common import map_blocks, tidy
from dyadic.llm.pretokens import LETTER, char_classes, text_list

ORDER = 5
PER_LANGUAGE = 600
MAX_LANGUAGES = 64
MAX_CHARS = 20_000
SAMPLE_CHARS = 16_000_000
#: Nats per character that a text may always exceed the mean of its language by: a text that mixes learned languages stays.
LEAST_EXCESS = 1.0
#: The same for short texts, over the square root of their length.
LEAST_SHORT = 4.0
UNKNOWN = "und"
BLOCK_BYTES = 1 << 20


def held_out(doc_id: Column) -> Column:
    """Whether a row is kept from learning."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def letters(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Normalised code points of all texts in a row, where each text begins, and its number of letters.

    Each text begins with one space; runs of other signs than letters are one space.
    """
    low = [t.lower() for t in texts]
    sizes = np.fromiter(map(len, low), np.int64, len(low)) + 1
    cuts = np.cumsum(sizes) - sizes
    points = np.frombuffer((" " + " ".join(low)).encode("utf-32-le"), np.uint32)
    if not texts:
        return points[:0], cuts, cuts
    letter = char_classes()[points] == LETTER
    counts = np.add.reduceat(letter, cuts, dtype=np.int64)
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    keep[cuts] = True
    new_cuts = np.cumsum(keep)[cuts] - 1
    return np.where(letter, points, 32)[keep], new_cuts, counts


def gram_hashes(points: np.ndarray, cuts: np.ndarray, order: int):
    """A function from (place of the last character, length) to hashes, lengths cut at the beginnings of texts."""
    values = wordarrays.mixed(points.astype(np.uint64) + np.uint64(1))
    begin = np.repeat(cuts, np.diff(np.append(cuts, len(points))))
    up, down = wordarrays.powers(len(values) + 1)
    sums = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * up[: len(values)], out=sums[1:])
    odd = np.uint64(0x9E3779B97F4A7C15)

    def hashed(last: np.ndarray, length: int):
        start = np.maximum(last - length + 1, begin[last])
        stop = last + 1
        return wordarrays.mixed((sums[stop] - sums[start]) * down[start] + np.maximum(stop - start, 0).astype(np.uint64) * odd)

    return hashed, begin


class HashTable:
    """A sorted array of hashes with a directory by their leading bits; rows of floats beside it."""

    def __init__(self, keys: np.ndarray, rows: np.ndarray):
        turn = np.argsort(keys)
        self.keys, self.rows = keys[turn], rows[turn]
        self.bits = max(1, int(len(keys)).bit_length() + 1)
        heads = (self.keys >> np.uint64(64 - self.bits)).astype(np.int64)
        self.first = np.searchsorted(heads, np.arange((1 << self.bits) + 1)).astype(np.int32)
        self.widest = int(np.diff(self.first).max()) if len(keys) else 0
        self.keys = np.append(self.keys, np.uint64(0))

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Row of each key, or -1."""
        at = self.first[(keys >> np.uint64(64 - self.bits)).astype(np.int64)]
        here = self.keys[at]
        found = np.where(here == keys, at, -1)
        more = np.flatnonzero((here < keys) & (at < len(self.keys) - 1))
        for step in range(1, self.widest):
            if not len(more):
                break
            spot = np.minimum(at[more] + step, len(self.keys) - 1)
            here = self.keys[spot]
            hit = (here == keys[more]) & (spot < len(self.keys) - 1)
            found[more[hit]] = spot[hit]
            more = more[(here < keys[more]) & (spot < len(self.keys) - 1)]
        return found


class Models:
    """Kneser-Ney models of several languages, fitted on labelled texts."""

    def __init__(self, samples: dict[str, list[str]], order: int = ORDER):
        self.languages, self.order = sorted(samples), order
        grams: list[dict] = [{} for _ in range(order + 1)]  # by order: hash -> (counts by language), context, suffix
        counted = [[None] * len(self.languages) for _ in range(order + 1)]
        for l, name in enumerate(self.languages):
            points, cuts, _ = letters(samples[name])
            hashed, begin = gram_hashes(points, cuts, order)
            places = np.arange(len(points))
            longer = None
            for k in range(order, 0, -1):
                if k == order:
                    last = places[places - begin >= k - 1]
                    keys, one, count = np.unique(hashed(last, k), return_index=True, return_counts=True)
                    last = last[one]
                else:  # continuation counts: distinct longer grams by what follows their first character
                    keys, one, count = np.unique(hashed(longer, k), return_index=True, return_counts=True)
                    last = longer[one]
                longer = last
                counted[k][l] = (keys, count, hashed(last - 1, k - 1) if k > 1 else np.zeros(len(last), np.uint64), hashed(last, k - 1) if k > 1 else np.zeros(len(last), np.uint64))
        width = len(self.languages)
        all_keys, all_rows, ctx_keys, ctx_rows = [], [], [], []
        lower = None
        signs = max((len(x[0]) for x in counted[1]), default=0) + 1
        self.floor = np.full(width, -np.log(signs), np.float32)
        for k in range(1, order + 1):
            keys = np.unique(np.concatenate([c[0] for c in counted[k]])) if width else np.zeros(0, np.uint64)
            context, suffix = np.zeros(len(keys), np.uint64), np.zeros(len(keys), np.uint64)
            count = np.zeros((len(keys), width))
            for l, (own, n, before, behind) in enumerate(counted[k]):
                at = np.searchsorted(keys, own)
                count[at, l], context[at], suffix[at] = n, before, behind
            contexts, back = np.unique(context, return_inverse=True)
            total, types = np.zeros((len(contexts), width)), np.zeros((len(contexts), width))
            np.add.at(total, back, count)
            np.add.at(types, back, count > 0)
            once, twice = (count == 1).sum(axis=0), (count == 2).sum(axis=0)
            discount = np.where(once > 0, once / np.maximum(once + 2 * twice, 1), 0.5)
            weight = np.where(total > 0, np.maximum(discount * types, 1e-9) / np.maximum(total, 1), 1.0)
            weight = np.minimum(weight, 1.0)
            shorter = np.full((len(keys), width), 1.0 / signs) if k == 1 else np.exp(lower.rows[lower.find(suffix)])
            chance = np.maximum(count - discount, 0) / np.maximum(total, 1)[back] + weight[back] * shorter
            rows = np.log(chance).astype(np.float32)
            lower = HashTable(keys, rows)
            all_keys.append(keys)
            all_rows.append(rows)
            if k > 1:
                ctx_keys.append(contexts)
                ctx_rows.append(np.log(weight).astype(np.float32))
            else:
                self.floor = (np.log(weight[0]) - np.log(signs)).astype(np.float32) if len(weight) else self.floor
        self.grams = HashTable(np.concatenate(all_keys), np.concatenate(all_rows))
        self.contexts = HashTable(np.concatenate(ctx_keys), np.concatenate(ctx_rows)) if ctx_keys else HashTable(np.zeros(0, np.uint64), np.zeros((0, width), np.float32))
        self.calibrate({})

    def entropies(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Cross-entropy per character of each text in each language (nats), characters scored, and letters."""
        points, cuts, n_letters = letters(texts)
        lengths = np.diff(np.append(cuts, len(points)))
        n = np.maximum(lengths - 1, 0)
        total = np.zeros((len(texts), len(self.languages)))
        if not len(points) or not self.languages:
            return total, n, n_letters
        hashed, begin = gram_hashes(points, cuts, self.order)
        place = np.arange(len(points))
        place = place[place > begin]  # the space that begins a text is given
        score = np.zeros((len(points), len(self.languages)), np.float32)
        todo = place
        for k in range(self.order, 0, -1):
            if k > 1:
                todo_k = todo[todo - begin[todo] >= k - 1]
                rest = todo[todo - begin[todo] < k - 1]
            else:
                todo_k, rest = todo, todo[:0]
            row = self.grams.find(hashed(todo_k, k))
            hit = row >= 0
            score[todo_k[hit]] += self.grams.rows[row[hit]]
            missed = todo_k[~hit]
            if k > 1:
                row = self.contexts.find(hashed(missed - 1, k - 1))
                known = row >= 0
                score[missed[known]] += self.contexts.rows[row[known]]
            else:
                score[missed] += self.floor
            todo = np.concatenate([missed, rest])
        total = np.add.reduceat(score, cuts, axis=0, dtype=np.float64)
        return -total / np.maximum(n, 1)[:, None], n, n_letters

    def calibrate(self, samples: dict[str, list[str]]) -> None:
        """Limits of the cross-entropy by language: mean, and what long and short texts exceed it by at the 99.9th percentile (short ones: and half as much again)."""
        self.limits = np.full((len(self.languages), 3), np.inf)
        for l, name in enumerate(self.languages):
            texts = samples.get(name) or []
            h, n, found = self.entropies(texts)
            ok = (found > 0) & (n > 0)
            if ok.sum() < 20:
                continue
            h, n = h[ok, l], n[ok]
            mean = float(np.average(h, weights=n))
            far = h - mean
            long = n >= 200
            a = float(np.quantile(far[long], 0.999)) if long.any() else 0.0
            b = float(np.quantile(np.maximum(far - max(a, 0), 0) * np.sqrt(n), 0.999))
            self.limits[l] = mean, max(a, LEAST_EXCESS), 1.5 * max(b, LEAST_SHORT)

    def predict(self, texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, score and rejection of each text."""
        h, n, found = self.entropies(texts)
        if not self.languages:
            return [UNKNOWN] * len(texts), np.zeros(len(texts)), np.ones(len(texts), bool)
        best = h.argmin(axis=1)
        least = h[np.arange(len(h)), best]
        odds = np.exp(-np.minimum(n, 50)[:, None] * (h - least[:, None]))
        none = found == 0
        score = np.where(none, 0.0, 1 / odds.sum(axis=1))
        mean, a, b = self.limits[best].T
        rejected = none | (least > mean + a + b / np.sqrt(np.maximum(n, 1)))
        return [UNKNOWN if e else self.languages[i] for i, e in zip(best.tolist(), none.tolist(), strict=True)], score, rejected


def sample_rows(docs: DataFrame, per_language: int = PER_LANGUAGE, max_languages: int = MAX_LANGUAGES) -> dict[str, list[str]]:
    """The bounded, labelled sample: by language, texts in the order of a hash of their ids."""
    usable = docs.where(F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & ~held_out(F.col("doc_id")))
    counts = usable.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(max_languages).collect()
    if not counts:
        return {}
    share = F.create_map(*[F.lit(x) for r in counts for x in (r["lang"], min(1.0, 1.1 * per_language / r["count"]))])
    spot = F.pmod(F.xxhash64(F.lit(11), "doc_id"), F.lit(1 << 30))
    few = usable.where(spot < F.coalesce(share[F.col("lang")], F.lit(0.0)) * (1 << 30)).where(F.col("text").isNotNull() & (F.length("text") <= MAX_CHARS)).select("lang", "doc_id", "text", spot.alias("spot"))
    first = Window.partitionBy("lang").orderBy("spot", "doc_id", "text")
    chars = F.sum(F.length("text")).over(first.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    chosen = few.withColumn("k", F.row_number().over(first)).where(F.col("k") <= per_language)
    rows = chosen.withColumn("chars", chars).where(F.col("chars") <= SAMPLE_CHARS // len(counts)).select("lang", "text", "k").collect()
    out: dict[str, list[str]] = {}
    for r in sorted(rows, key=lambda r: (r["lang"], r["k"])):
        out.setdefault(r["lang"], []).append(r["text"])
    return out


def fit(docs: DataFrame, order: int = ORDER, per_language: int = PER_LANGUAGE) -> Models:
    """Models of the labelled rows: four of five sampled rows are fitted, the fifth calibrates the rejection."""
    sample = sample_rows(docs, per_language)
    parts = {name: ([t for i, t in enumerate(texts) if i % 5 or len(texts) < 25], [t for i, t in enumerate(texts) if i % 5 == 0 and len(texts) >= 25]) for name, texts in sample.items()}
    models = Models({name: a for name, (a, _) in parts.items()}, order)
    models.calibrate({name: b for name, (_, b) in parts.items()})
    del sample, parts
    tidy(docs.sparkSession)
    return models


def identify(docs: DataFrame, models: Models, columns: list[str]) -> DataFrame:
    """The given columns (text among them) of every row, with lang_pred, score and rejected."""
    shipped = docs.sparkSession.sparkContext.broadcast(models)
    kept = [f for f in docs.schema.fields if f.name in columns and f.name not in ("lang_pred", "score", "rejected")]
    names = [f.name for f in kept]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept) + ", lang_pred string, score double, rejected boolean"
    text_at = names.index("text")

    def make():
        def work(block):
            lang, score, rejected = shipped.value.predict(text_list(block.column(text_at)))
            return pa.RecordBatch.from_arrays([*block.columns, pa.array(lang, pa.string()), pa.array(score), pa.array(rejected)], [*names, "lang_pred", "score", "rejected"])

        return work

    return map_blocks(docs, [f"`{n}`" for n in names], schema, make, max_bytes=BLOCK_BYTES)
