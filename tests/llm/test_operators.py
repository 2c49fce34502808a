"""Operators on small tables: nulls, empty and long texts, ties, repeated rows, empty tables, extra columns."""

import hashlib
import math
import textwrap
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from dyadic.llm import bpe, flac, fm_index, html_template, language_id, license_scan, line_dedup, ngram_lm, order_minhash, token_store
from dyadic.llm.common import fresh_folder
from tests.llm.test_arrays import WORD, brute_hits, lower

LONG = " ".join(f"word{i % 977} x{i}" for i in range(30000))
ROWS = [(1, "the cat sat on the mat\nsecond line of text", "en"), (2, None, None), (3, "", "fr"), (4, "The cat sat on the mat \nother line here\n\nx", "en"), (4, "The cat sat on the mat \nother line here\n\nx", "en"), (5, LONG, "en"), (6, "12 !!", None), (None, "the cat sat on the mat", "en"), (7, "le chat\tété là-bas 中文 'tis  ok", "fr")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(*r, 0, "extra", True) for r in ROWS], "doc_id bigint, text string, lang string, n_words int, first string, slice boolean").repartition(2)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def test_line_dedup(docs, empty):
    out = line_dedup.dedup_lines(docs).orderBy("doc_id").collect()
    assert len(out) == len(ROWS)
    by = {r["doc_id"]: r for r in out}
    assert by[1]["n_dropped"] == 0 and by[1]["n_lines"] == 2
    assert by[4]["text"] == "other line here\n\nx" and by[4]["n_dropped"] == 1
    assert by[2]["n_lines"] == 1 and by[2]["text"] == "" and by[None]["text"] == "the cat sat on the mat"
    assert by[5]["text"] == LONG and by[1]["first"] == "extra"
    assert line_dedup.dedup_lines(empty).count() == 0
    names = ["drops", "gone", "doc_of", "tag_of", "n_lines", "tag", "pos", "h1", "hot_first", "_doc", "_tag"]
    clashing = line_dedup.dedup_lines(docs.select("doc_id", "text", *(F.lit(k).alias(c) for k, c in enumerate(names))))
    assert clashing.columns == ["doc_id", "text", *(c for c in names if c != "n_lines"), "n_lines", "n_dropped"]
    assert sorted(r["n_dropped"] for r in clashing.collect()) == sorted(r["n_dropped"] for r in out) and clashing.first()["drops"] == 0


def test_line_dedup_of_a_frequent_line(spark):
    """One line is a third of all: its slices agree on the first document."""
    rows = [(i, f"the same line everywhere\nline {i} of its own\nand one more {i}") for i in range(900, 0, -1)]
    out = {r["doc_id"]: r["n_dropped"] for r in line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert out == {i: int(i > 1) for i in range(1, 901)}


def test_license_scan(spark, docs, empty):
    grant = dict(license_scan.SENTENCES)
    mit = "\n".join(grant[k] for k in ("mit-grant", "mit-notice", "mit-as-is"))
    rows = [(1, f"Intro. {mit}\nEnd."), (2, "ALL  RIGHTS reserved!\nLicensed under CC BY-NC 4.0."), (2, None), (3, ""), (None, "All rights reserved.")]
    out = license_scan.scan(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    got = sorted((str(r["doc_id"]), r["licenses"]) for r in out)
    assert ("1", ["MIT"]) in got and ("2", ["CC-BY-NC-4.0", "Proprietary"]) in got and ("2", []) in got and ("None", ["Proprietary"]) in got
    assert license_scan.scan(docs).count() == len(ROWS) and license_scan.scan(empty).count() == 0


def test_every_licence_rule_on_wrapped_comments(spark):
    """Each rule's text, wrapped and behind comment signs, gives that licence alone; BSD-3 is not BSD-2 as well."""
    wordings = {}
    for name, text in license_scan.SENTENCES:
        wordings.setdefault(name, []).append(text)
    rows, want = [], []
    for license, steps in license_scan.RULES:
        for turn in range(max(len(wordings[x]) for x in steps)):
            whole = [wordings[x][min(turn, len(wordings[x]) - 1)] for x in steps]
            for sign in ("", " * ", "# "):
                rows.append((len(rows), "\n".join(f"{sign}{line}" for part in whole for line in [*textwrap.wrap(part, 76), ""])))
                want.append([license])
    rows += [(len(rows), "A heading\nAll rights reserved\nReleased under the MIT License"), (len(rows) + 1, "no licence\nat all.")]
    want += [["MIT", "Proprietary"], []]
    got = {r["doc_id"]: r["licenses"] for r in license_scan.scan(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert [got[i] for i in range(len(rows))] == want


def test_language_id(spark, docs, empty):
    r, some = np.random.default_rng(4), {"en": "the house is on the hill where a dog and that man sit at dawn or go to the old shop".split(), "fr": "la maison est sur une colline où le chien et cet homme sont assis chez eux ou vont au bourg".split()}
    rows = [(i, " ".join(r.choice(some["en" if i % 2 else "fr"], int(r.integers(3, 30)))), "en" if i % 2 else "fr") for i in range(400)]
    train = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    models = language_id.fit(train)
    out = {r["text"]: r for r in language_id.identify(docs, models, docs.columns).collect()}
    assert out[None]["lang_pred"] == "und" and out[None]["score"] == 0 and out["12 !!"]["rejected"]
    assert out["the cat sat on the mat"]["lang_pred"] == "en"
    strange = spark.createDataFrame([(1, "жжщ ыъ эюя " * 40)], "doc_id bigint, text string")
    assert language_id.identify(strange, models, ["doc_id", "text"]).first()["rejected"]
    assert language_id.identify(empty, models, ["doc_id", "text"]).count() == 0
    assert language_id.identify(docs, language_id.fit(empty), ["doc_id", "text"]).where("lang_pred <> 'und'").count() == 0
    held = train.withColumn("h", language_id.held_out(F.col("doc_id"))).where("h").first()["doc_id"]
    assert zlib.crc32(str(held).encode()) % 5 == 0


def test_near_duplicates(spark, docs, empty):
    r = np.random.default_rng(1)
    base = [f"w{x}" for x in r.integers(0, 5000, 200)]
    copies = [" ".join([*base[:k], "changed", *base[k + 1 :]]) for k in range(10, 190, 15)]
    other = [" ".join(f"w{x}" for x in r.integers(0, 5000, 200)) for _ in range(5)]
    rows = [(100, " ".join(base)), (101, " ".join(base).upper()), *[(110 + i, t) for i, t in enumerate(copies)], *[(200 + i, t) for i, t in enumerate(other)], (300, "a b"), (301, "a b"), (302, "a c")]
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {x["doc_id"]: x["class_id"] for x in order_minhash.near_duplicates(table).collect()}
    assert {got[i] for i in got if i < 200} == {100}
    assert all(got[200 + i] == 200 + i for i in range(5)) and got[301] == 300 and got[302] == 302
    kept = order_minhash.keep_one(docs)
    assert kept.columns == docs.columns
    ids = [x["doc_id"] for x in kept.collect()]
    assert ids.count(4) == 1 and None in ids and ids.count(2) + ids.count(3) == 1
    assert order_minhash.near_duplicates(empty).count() == 0


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(50, 51)], "a bigint, b bigint")
    got = {r["node"]: r["label"] for r in order_minhash.components(edges).collect()}
    assert {got[i] for i in range(21)} == {0} and got[51] == 50


def test_decontamination(spark, docs, empty):
    items = [(1, "the cat sat"), (2, LONG[:200]), (3, None), (10, "the cat sat on the mat second line of text and more words")]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    clashing = docs.select("doc_id", "text", *(F.lit(1).alias(c) for c in ("doc_of", "tag_of", "_doc", "_tag", "all_spans", "all_text", "tag")))
    for table, block_words in ((docs, fm_index.BLOCK_WORDS), (docs, 20), (clashing, 20)):
        out = fm_index.find_phrases(table, bench, block_words=block_words).collect()
        assert len(out) == len(ROWS)
        for r in out:
            words, hit, found = brute_hits([r["text"]], items)[0]
            assert (r["n_words"], r["n_hit"], set(r["items"])) == (words, hit, found)
            assert r["contaminated"] == (hit > 0 and 20 * hit >= words)
    assert fm_index.find_phrases(empty, bench).count() == 0
    assert fm_index.find_phrases(docs, bench.where("false")).where("contaminated").count() == 0


def test_bpe_documents(docs, empty):
    from dyadic import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    out = bpe.encode_documents(docs, path).collect()
    assert len(out) == len(ROWS)
    assert sorted(bytes(r["decoded"]).decode() for r in out) == sorted(t or "" for _, t, _ in ROWS)
    assert bpe.digests(bpe.encode_documents(empty, path)).count() == 0


def test_token_store(spark, docs, empty):
    from dyadic import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    folder = fresh_folder(spark, "store")
    token_store.write_store(docs, folder, path)
    library = Tokenizer.from_file(path)
    want = sorted(([-1 if i is None else i, library.encode(t or "", add_special_tokens=False).ids + [2]] for i, t, _ in ROWS), key=lambda x: x[0])
    got = sorted(([-1 if r["doc_id"] is None else r["doc_id"], r["start"], np.frombuffer(r["ids"], "<u4").tolist()] for r in token_store.read_documents(spark, folder).collect()), key=lambda x: x[1])
    assert [[a, c] for a, _, c in got] == want
    assert [b for _, b, _ in got] == np.cumsum([0, *(len(c) for _, _, c in got)])[:-1].tolist()
    sums = {(r["doc_id"], r["start"]): r for r in token_store.read_digests(spark, folder).collect()}
    assert all(sums[None if a == -1 else a, b]["ids_crc32"] == zlib.crc32(np.array(c, "<u4").tobytes()) for a, b, c in got)
    chunks = spark.read.parquet(f"{folder}/rows").where("kind = 'chunk'")
    assert chunks.count() == chunks.select("digest").distinct().count()
    folder = fresh_folder(spark, "store")
    token_store.write_store(empty, folder, path)
    assert token_store.read_digests(spark, folder).count() == 0


@pytest.mark.parametrize("alone", [True, False])
def test_backoff_scores(spark, docs, empty, alone):
    rows = [(i, t) for i, t, _ in ROWS] + [(8, "the cat sat on a hat and the cat sat on the mat")]
    table = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    grams = lambda w: Counter(tuple(w[i : i + k]) for k in (1, 2, 3) for i in range(len(w) - k + 1))
    words = [WORD.findall(lower(t or "")) for _, t in rows]
    total = sum((grams(w) for w in words), Counter())
    n = sum(map(len, words))
    want = []
    for (_, _), w in zip(rows, words, strict=True):
        own = grams(w) if alone else Counter()
        left = lambda g, own=own: total[g] - own[g]
        s = 0.0
        for p in range(len(w)):
            k = longest = min(3, p + 1)
            while k > 1 and left(tuple(w[p - k + 1 : p + 1])) <= 0:
                k -= 1
            if k > 1:
                s += math.log(left(tuple(w[p - k + 1 : p + 1])) / left(tuple(w[p - k + 1 : p])))
            else:
                s += math.log(max(left((w[p],)), 1) / max(n - (len(w) if alone else 0), 1))
            s += (longest - k) * math.log(0.4)
        want.append((len(w), round(s, 6)))
    got = ngram_lm.score_documents(table, exclude_self=alone).collect()
    got_pairs = sorted((r["n_words"], round(r["log_score"], 6)) for r in got)
    assert [n for n, _ in got_pairs] == [n for n, _ in sorted(want)]
    assert [s for _, s in got_pairs] == pytest.approx([s for _, s in sorted(want)], abs=1e-5)
    assert all((r["mean_log_score"] is None) == (r["n_words"] == 0) for r in got)
    assert ngram_lm.score_documents(empty).count() == 0


def test_backoff_scores_by_a_table(spark):
    """Documents scored by a written table of other documents, and by their own corpus without leaving themselves out."""
    rows = [(i, f"the cat {i % 3} sat on the mat {i % 5} again") for i in range(30)] + [(40, LONG), (41, None)]
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    own = {r["doc_id"]: r["log_score"] for r in ngram_lm.score_documents(table, exclude_self=False).collect()}
    counts = ngram_lm.count_table(table)
    by_table = {r["doc_id"]: r["log_score"] for r in ngram_lm.score_documents(table, counts=counts).collect()}
    assert by_table == pytest.approx(own) and len(own) == 32
    strange = ngram_lm.score_documents(spark.createDataFrame([(1, "zzz yyy")], "doc_id bigint, text string"), counts=counts).first()
    n = counts.first()["words"]
    assert strange["log_score"] == pytest.approx(2 * math.log(1 / n) + math.log(0.4))


def test_rows_of_blocks_and_partitions_grow_with_the_corpus():
    for size in (1 << 30, 30 << 30, 1 << 40, 100 << 40):
        block, part = ngram_lm.sizes_for(size)
        rows = size / block * size / part
        assert rows <= 1.01 * size / ngram_lm.ROW_BYTES or (block, part) == (ngram_lm.BLOCK_BYTES, ngram_lm.PARTITION_BYTES)
        assert 2 ** ngram_lm.partition_bits(size) <= max(64, 2 * size / part)
    assert ngram_lm.sizes_for(30 << 30) == (4 << 20, 8 << 20) and ngram_lm.sizes_for(100 << 40)[0] < 110 << 20


def test_flac_documents(docs, empty):
    media = flac.encode_texts(docs)
    out = flac.decode_features(media).collect()
    pad = lambda b: b + bytes(-len(b) % 64 or (0 if b else 64))
    assert sorted(r["payload_sha256"] for r in out) == sorted(hashlib.sha256(pad((t or "").encode())).hexdigest() for _, t, _ in ROWS)
    blocks = flac.pcm_blocks(media.where("doc_id = 5")).orderBy("block").collect()
    assert [r["sample_offset"] for r in blocks] == [4096 * k for k in range(len(blocks))]
    assert flac.decode_features(flac.encode_texts(empty)).count() == 0


PAGE = '<!DOCTYPE html><html><head><title>T</title><style>p{}</style></head><body><nav><ul>%s</ul></nav><div class="ad">buy</div><article><h1>Head %d</h1><p><b>One &amp; two.<br><p>Three\n four</p>%s</article><footer>&copy; x</footer></body></html>'


def test_html_template(spark):
    pages = [(i, f"http://h.example/{i}", PAGE % ("<li><a href=x>m</a></li>" * (1 + i % 3), i, '<div class="comments"><p>nice</p></div>' if i % 2 else "")) for i in range(12)]
    plain = [(50 + i, f"https://plain.example/{i}", f"<body><div class=menu><a href=a>go</a></div><div id=c><p>Long story number {i} told in full here.</p></div><div class=footer>end</div>") for i in range(5)]
    odd = [(90, None, None), (91, "http://one.example/", "<p>only &lt;this&gt;"), (92, "http://one.example/x", ""), (93, "nonsense", "<p a='")]
    table = spark.createDataFrame([*pages, *plain, *odd, pages[0]], "page_id bigint, url string, html string")
    got = {r["page_id"]: r["text"] for r in html_template.extract_pages(table).collect()}
    assert all(got[i] == f"Head {i}\nOne & two.\nThree four" for i in range(12))
    assert all(got[50 + i] == f"Long story number {i} told in full here." for i in range(5))
    assert got[90] == "" and got[91] == "only <this>" and got[92] == ""
    assert html_template.extract_pages(table.where("false")).count() == 0


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    base = [f"alpha{i} beta{i % 7} gamma" for i in range(60)]
    rows = [(i, "\n".join(f"{base[(i * 3 + k) % 60]} line {i} of {k} tells the story" for k in range(6)), "en", "s", 10) for i in range(60)]
    rows += [(100, rows[0][1], "en", "s", 10), (101, "12345 !!", "en", "s", 8), (102, "the passage " + " ".join(base[:8]), "en", "s", 30)]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, " ".join(base[:8]))], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    out = {r["doc_id"] for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert out >= set(range(60)) - {0} and 101 not in out and 102 not in out
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "line_dedup", "near_dedup", "decontamination", "byte_bpe"]


def test_links_do_not_depend_on_leaders(spark, monkeypatch):
    """Without any leader, and with all buckets of three and more as large ones in several blocks, the classes are whole."""
    r = np.random.default_rng(3)
    word = lambda n: [f"w{x}" for x in r.integers(0, 10**6, n)]
    shared, rows = word(70), []
    for i in range(15):
        own = word(70)
        rows += [(3 * i + k, " ".join(shared + own + word(3 * k))) for k in range(3)]
    nobody = lambda inside, turn: inside.selectExpr("doc_id as a", "doc_id as b").where("false")
    monkeypatch.setattr(order_minhash, "_star", nobody)
    monkeypatch.setattr(order_minhash, "SMALL", 2)
    monkeypatch.setattr(order_minhash, "BLOCK_MEMBERS", 4)
    got = {x["doc_id"]: x["class_id"] for x in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {i: i - i % 3 for i in range(45)}


def test_candidates_of_moved_repeated_and_short_texts(spark):
    """With ``moved``: pairs whose similarity is at the limit or over it, and whose picks differ in order or in number: all are found."""
    r = np.random.default_rng(5)
    word = lambda n: [f"w{x}" for x in r.integers(0, 10**6, n)]
    pairs = []
    for _ in range(100):
        x = word(80)
        pairs.append((x, x[40:] + x[:40]))  # two halves swapped
        parts = [word(40) for _ in range(4)]
        pairs.append((sum(parts, []), sum((parts[k] for k in r.permutation(4)), [])))
        x = word(80)
        pairs.append((x, x + x))  # written twice
        x = word(9)
        pairs.append((x[:8], x))  # 4 of 5 shingles in common
    rows = [(2 * i + k, " ".join(x)) for i, p in enumerate(pairs) for k, x in enumerate(p)]
    got = {x["doc_id"]: x["class_id"] for x in order_minhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), moved=True).collect()}
    assert [i for i in range(len(pairs)) if got[2 * i + 1] != got[2 * i] or got[2 * i] != 2 * i] == []


def aligned(a, b):
    """Similarity by a plain alignment of labelled shingles: the longest common subsequence m of n and k, as m / (n + k - m)."""

    def labelled(words):
        runs = [tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))]
        return [(x, runs[:i].count(x)) for i, x in enumerate(runs)]

    x, y = labelled(a), labelled(b)
    row = [0] * (len(y) + 1)
    for p in x:
        before, row = row, [0]
        for k, q in enumerate(y):
            row.append(before[k] + 1 if p == q else max(row[-1], before[k + 1]))
    return row[-1] / (len(x) + len(y) - row[-1])


def test_near_duplicates_against_brute_force(spark):
    """Edited, cut, moved and repeated texts: the classes are the components of all pairs at 0.8 by a plain alignment."""
    r = np.random.default_rng(11)
    word = lambda n: [f"w{x}" for x in r.integers(0, 3000, n)]
    rows = []
    for _ in range(14):
        base = word(int(r.integers(4, 70)))
        rows += [base, base + word(1), base[: max(1, len(base) * 9 // 10)], base[len(base) // 2 :] + base[: len(base) // 2], base + base]
        for share in (0.01, 0.02, 0.04, 0.06):
            rows.append([w if r.random() > share else "edit" for w in base])
    labels = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if labels[i] != labels[j] and aligned(rows[i], rows[j]) >= 0.8:
                low, high = sorted((labels[i], labels[j]))
                labels = [low if x == high else x for x in labels]
    table = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(rows)], "doc_id bigint, text string")
    got = {x["doc_id"]: x["class_id"] for x in order_minhash.near_duplicates(table).collect()}
    assert [got[i] for i in range(len(rows))] == labels
    assert any(labels[9 * k] != labels[9 * k + 3] for k in range(14))  # swapped halves are not alike
    kept = order_minhash.keep_one(table.withColumn("rep", F.lit(1)).withColumn("label", F.lit(2))).collect()
    assert sorted(x["doc_id"] for x in kept) == sorted(set(labels))


def test_unlike_texts_of_one_id_stay(spark):
    rows = [(1, "one two three four five six"), (1, "seven eight nine ten eleven twelve"), (1, "one two three four five six"), (2, "one two three four five six")]
    kept = order_minhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted(tuple(x) for x in kept) == sorted({rows[0], rows[1]})


def test_html_short_slots_and_mixed_layouts(spark):
    """Short titles and bylines stay beside a long story; on a host with articles, pages of another layout keep their text."""
    story = "A long story told in full. " * 40
    short = [(i, f"http://short.example/{i}", f"<body><h1>Title {i}</h1><div id=c><p>{story}{i}</p></div><div id=by>By author {i}</div>") for i in range(5)]
    mixed = [(20 + i, f"http://mixed.example/{i}", f"<body><nav>go</nav><article><p>Story {i} of an article</p></article>" if i < 8 else f"<body><nav>go</nav><div><p>Story {i} elsewhere</p></div>") for i in range(10)]
    got = {r["page_id"]: r["text"] for r in html_template.extract_pages(spark.createDataFrame([*short, *mixed], "page_id bigint, url string, html string")).collect()}
    assert all(got[i] == f"Title {i}\n{story}{i}\nBy author {i}" for i in range(5))
    assert all(got[20 + i] == (f"Story {i} of an article" if i < 8 else f"Story {i} elsewhere") for i in range(10))


def test_pipeline_keeps_ids(spark, docs):
    from dyadic import _tokenizer_assets

    import corpus_pipeline

    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    token = {rank: part for part, rank in ranks.items()}
    out = corpus_pipeline.encode(spark, docs, "").collect()
    ids = [np.frombuffer(r["ids"], "<u4").tolist() for r in out]
    assert sorted(b"".join(token[i] for i in x).decode() for x in ids) == sorted(t or "" for _, t, _ in ROWS)
    assert all(r["n_tokens"] == len(x) and r["ids_sha256"] == bpe.sha256_of(x) for r, x in zip(out, ids, strict=True))


def test_html_slots_decide(spark):
    """Pages without article, main or a listed word: the template finds the text; an empty one takes the boilerplate as well."""
    page = "<body><div class=q1><a href=/>Start</a> <a href=/b>More {i}</a></div><div class=q2>The same slogan on every page.</div><div class=q3><h1>Title {i}</h1><p>Story {i} told in full.</p>{box}</div><div class=q4>Made by us</div></body>"
    box = "<div class=q5>Also see <a href=x>this story and that one</a></div><p>End {i}.</p>"
    rows = [(i, f"http://slots.example/{i}", page.format(i=i, box=box.format(i=i) if i % 2 else "")) for i in range(8)]
    want = {i: f"Title {i}\nStory {i} told in full." + (f"\nEnd {i}." if i % 2 else "") for i in range(8)}
    got = {r["page_id"]: r["text"] for r in html_template.extract_pages(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()}
    assert got == want
    for i, _, html in rows:
        plain = html_template.extract(None, html)
        assert plain != want[i] and set(want[i].split("\n")) < set(plain.split("\n"))


def test_html_two_layouts_and_boxes_in_articles(spark):
    """Each of two layouts has slots of its own; optional boxes in an article nest; many and unclosed elements, long pages."""
    one = "<body><div class=top><a href=a>Home</a></div><article><h1>A{i}</h1><p>Text {i} one.</p>{box}<p>After {i}.</article><div class=x>Other {i} text</div></body>"
    box = "<div class=follow><a href=f>Follow us</a> <a href=g>here</a></div><div class=comments><p>Reader {i} says</p></div>"
    two = "<body><div class=head2>Always this line</div><div class=body2><h2>B{i}</h2><p>Words {i} two.</div><div class=foot2>Always that line</div></body>"
    rows = [(i, f"http://two.example/{i}", one.format(i=i, box=box.format(i=i) if i % 3 else "")) for i in range(20)]
    rows += [(100 + i, f"http://two.example/b{i}", two.format(i=i)) for i in range(5)]
    rows += [(200, "http://deep.example/", "<b>" * 20000 + "x" + "</i>" * 20000 + "<p>y"), (201, "http://long.example/", "<article><p>" + "word &amp; " * 200000)]
    table = spark.createDataFrame([(*r, 1, 2, "t") for r in rows], "page_id bigint, url string, html string, host int, slice int, template string")
    got = {r["page_id"]: r["text"] for r in html_template.extract_pages(table).collect()}
    assert [got[i] for i in range(20)] == [f"A{i}\nText {i} one.\nAfter {i}." for i in range(20)]
    assert [got[100 + i] for i in range(5)] == [f"B{i}\nWords {i} two." for i in range(5)]
    assert got[200] == "x\ny" and got[201] == ("word & " * 200000).strip()


def test_html_templates_by_shuffle(spark, monkeypatch):
    pages = [(i, f"http://h.example/{i}", PAGE % ("<li><a href=x>m</a></li>", i, "")) for i in range(40)] + [(90, None, "<p>a")]
    monkeypatch.setattr(html_template, "TEMPLATE_BYTES", 0)
    got = {r["page_id"]: r["text"] for r in html_template.extract_pages(spark.createDataFrame(pages, "page_id bigint, url string, html string")).collect()}
    assert got == {i: f"Head {i}\nOne & two.\nThree four" for i in range(40)} | {90: "a"}


def one_class_each(texts):
    """Least id of each text's class: equal words, equal texts where there are none, and all pairs at 0.8 by a plain alignment."""
    ids, words = list(texts), {i: WORD.findall(lower(t)) for i, t in texts.items()}
    labels = {i: i for i in ids}
    for n, i in enumerate(ids):
        for j in ids[:n]:
            if labels[i] != labels[j]:
                a, b = words[i], words[j]
                if a == b and (a or texts[i].strip() == texts[j].strip()) or (a and b and aligned(a, b) >= 0.8):
                    low, high = sorted((labels[i], labels[j]))
                    labels = {k: low if x == high else x for k, x in labels.items()}
    return labels


def test_pipeline_against_brute_force(spark, tmp_path):
    """Nulls, empty and long texts, repeated rows, copies, shared lines and benchmark passages through all five stages."""
    from dyadic import _tokenizer_assets
    import tiktoken

    import corpus_pipeline

    r = np.random.default_rng(21)
    syllables = ["la", "ri", "mo", "ten", "sa", "vor", "ke", "dun"]
    words = ["".join(r.choice(syllables, r.integers(1, 4))) for _ in range(900)]
    text = lambda n: "\n".join(" ".join(r.choice(words, 14)) for _ in range(n))
    passage = " ".join(r.choice(words, 40))
    rows = [[i, text(int(r.integers(1, 7)))] for i in range(60)]
    for i in range(60, 75):
        edited = rows[i - 60][1].split(" ")
        edited[len(edited) // 2] = "changed"
        rows.append([i, " ".join(edited)])
    rows += [[i, f"{text(2)}\n{passage}"] for i in range(75, 79)]
    rows += [[79, rows[3][1]], [80, None], [81, ""], [82, "12 !!"], [83, text(400)], [84, "one line that all of them share"], [85, f"{text(1)}\none line that all of them share\n{text(1)}"], [85, None]]
    rows[-1][1] = rows[-2][1]
    table = [(i, t, "xx", "s", len(t) if t is not None else None) for i, t in rows]
    spark.createDataFrame(table, "doc_id bigint, text string, lang string, source string, n_chars bigint").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([("b1", passage), ("b2", None)], "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    documents = spark.read.parquet(f"{tmp_path}/documents.parquet")
    kept = sorted({(x["doc_id"], x["text"]) for x in corpus_pipeline.identify_language(spark, documents, str(tmp_path)).collect()})
    assert {i for i, _ in kept} == set(range(86)) - {80, 81, 82}
    strip = " \t\n\v\f\r"
    first = {}
    for i, t in kept:
        for line in t.split("\n"):
            first.setdefault(lower(line.strip(strip)), i)
    texts = {i: "\n".join(x for x in t.split("\n") if len(x.strip(strip)) < 10 or first[lower(x.strip(strip))] == i) for i, t in kept}
    labels = one_class_each(texts)
    texts = {i: t for i, t in texts.items() if labels[i] == i}
    hits = brute_hits(list(texts.values()), [("b1", passage)])
    texts = {i: t for (i, t), (n, hit, _) in zip(texts.items(), hits, strict=True) if not (hit > 0 and 20 * hit >= n)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), special_tokens={})
    want = {i: library.encode_ordinary(t) for i, t in texts.items()}
    out = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert len(out) == len(want)
    assert {x["doc_id"]: np.frombuffer(x["ids"], "<u4").tolist() for x in out} == want
    assert not {75, 60, 79} <= set(want)


def test_pipeline_of_empty_tables(spark, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([], "item_id string, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_language_entropies_by_a_plain_model():
    """Interpolated Kneser-Ney written out with dictionaries gives the same cross-entropy."""
    samples = {"a": ["the cat sat on the mat", "a cat and a hat", "that hat"], "b": ["le chat est la", "la table et le chat"]}
    order = 3
    models = language_id.Models(samples, order)
    every = {name: [" " + " ".join("".join(c if c.isalpha() else " " for c in t.lower()).split()) for t in texts] for name, texts in samples.items()}
    signs = max(len({t[i] for t in every[name] for i in range(1, len(t))} | {" "}) for name in every) + 1
    for l, name in enumerate(sorted(samples)):
        counts = [None] * (order + 1)
        counts[order] = Counter(t[i - order + 1 : i + 1] for t in every[name] for i in range(order - 1, len(t)))
        for k in range(order - 1, 0, -1):
            counts[k] = Counter(g[1:] for g in counts[k + 1])

        def chance(gram, counts=counts):
            if not gram:
                return 1.0 / signs
            k = len(gram)
            values = list(counts[k].values())
            once, twice = values.count(1), values.count(2)
            discount = once / max(once + 2 * twice, 1) if once else 0.5
            total = sum(n for g, n in counts[k].items() if g[:-1] == gram[:-1])
            if not total:
                return chance(gram[1:])
            kinds = sum(1 for g in counts[k] if g[:-1] == gram[:-1])
            weight = min(max(discount * kinds, 1e-9) / total, 1.0)
            return max(counts[k][gram] - discount, 0) / total + weight * chance(gram[1:])

        for text in ("the chat", "mat hat", "zebra", "le mat"):
            t = " " + text
            want = -sum(math.log(chance(t[max(0, i - order + 1) : i + 1])) for i in range(1, len(t))) / len(text)
            assert models.entropies([text])[0][0, l] == pytest.approx(want, abs=0.02)


def test_a_language_that_was_not_learned_is_rejected():
    """Invented languages of one script: texts of the one left out go, held-out and mixed texts of the others stay."""
    r = np.random.default_rng(13)
    sets = {name: ["".join(r.choice(list(letters), 2 + int(r.integers(0, 2)))) for _ in range(40)] for name, letters in (("a", "aeioubdlmnr"), ("b", "aeioughkstw"), ("c", "aeiouzxqvpf"))}
    text = lambda name: " ".join("".join(r.choice(sets[name], int(r.integers(1, 3)))) for _ in range(120))
    models = language_id.Models({n: [text(n) for _ in range(200)] for n in "ab"})
    models.calibrate({n: [text(n) for _ in range(50)] for n in "ab"})
    assert models.predict([text("c") for _ in range(40)])[2].mean() > 0.95
    names, _, rejected = models.predict([text(n) for n in "ab" for _ in range(40)])
    assert names == ["a"] * 40 + ["b"] * 40 and not rejected.any()
