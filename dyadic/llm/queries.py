"""Queries of the training-data operators with production parameters, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.llm import bpe, flac, fm_index, html_template, language_id, license_scan, line_dedup, ngram_lm, order_minhash, token_store
from dyadic.llm.common import fresh_folder


def tokenizer(name: str) -> str:
    from dyadic import _tokenizer_assets

    return _tokenizer_assets.path(name)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = license_scan.scan(documents(spark, sf_dir).select("doc_id", "text"))
    return out.select("doc_id", "n_known", F.array_join("ids", ",").alias("ids"), F.array_join("licenses", ",").alias("licenses"), "n_matches")


def op1_sql() -> str:
    """The catalogue and the rules as SQL: joins from each first sentence to the nearest next steps before another first one."""
    text = lambda x: "'" + x.replace("'", "''") + "'"
    known = ", ".join(f"({text(a)}, {text(b)})" for a, b in license_scan.catalogue_rows())
    rules = license_scan.ordered_rules()
    used = [i for _, steps in rules for i in steps]
    alone = [(name, steps[0]) for name, steps in rules if len(steps) == 1 and used.count(steps[0]) == 1]
    singles = ", ".join(f"({text(i)}, {text(name)})" for name, i in alone)
    views, hits, left = [], [f"SELECT doc_id, license FROM found JOIN (VALUES {singles}) AS r(id, license) USING (id)"], "found"
    for k, (name, steps) in enumerate(x for x in rules if (x[0], x[1][0]) not in alone or len(x[1]) > 1):
        chain = f"SELECT doc_id, o AS o0, pos, lead(o) OVER (PARTITION BY doc_id ORDER BY o) AS stop FROM {left} WHERE id = {text(steps[0])}"
        for n, step in enumerate(steps[1:], 1):
            before = ", ".join(f"c.o{m}" for m in range(n))
            chain = f"SELECT c.doc_id, {before}, min(g.o) AS o{n}, min(g.pos) AS pos, c.stop FROM ({chain}) c JOIN {left} g ON g.doc_id = c.doc_id AND g.id = {text(step)} AND g.o > c.o{n - 1} AND g.o < coalesce(c.stop, 1e15) AND g.pos <= c.pos + 1 + {license_scan.GAP} GROUP BY c.doc_id, {before}, c.stop"
        views.append(f"rule{k} AS MATERIALIZED ({chain})")
        places = ", ".join(f"o{m}" for m in range(len(steps)))
        views.append(f"left{k} AS MATERIALIZED (SELECT * FROM {left} f WHERE NOT EXISTS (SELECT 1 FROM (SELECT doc_id, unnest([{places}]) AS o FROM rule{k}) t WHERE t.doc_id = f.doc_id AND t.o = f.o))")
        hits.append(f"SELECT doc_id, {text(name)} FROM rule{k}")
        left = f"left{k}"
    signs = r"([.!?:;])[ \t\r\n]+|\n(?:[ \t\r#*;%/!<>|-]*\n)+"
    return rf"""
WITH known(sentence, id) AS (VALUES {known}),
cut AS (SELECT doc_id, unnest(parts) AS raw, unnest(range(len(parts))) AS pos
        FROM (SELECT doc_id, string_split(regexp_replace(text, '{signs}', '\1' || chr(30), 'g'), chr(30)) AS parts FROM documents)),
each AS (SELECT doc_id, pos, unnest(tries) AS raw, unnest(range(len(tries))) AS line
         FROM (SELECT doc_id, pos, CASE WHEN contains(raw, chr(10)) THEN list_concat([raw], string_split(raw, chr(10))) ELSE [raw] END AS tries FROM cut)),
norm AS (SELECT doc_id, pos, line, trim(regexp_replace(translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+', ' ', 'g')) AS sentence FROM each),
found AS MATERIALIZED (SELECT doc_id, pos, id, row_number() OVER (PARTITION BY doc_id ORDER BY pos, line) AS o FROM norm JOIN known USING (sentence)),
{", ".join(views)},
hits AS ({" UNION ALL ".join(hits)}),
per AS (SELECT doc_id, count(*) AS n_known, string_agg(id, ',' ORDER BY o) AS ids FROM found GROUP BY doc_id),
lic AS (SELECT doc_id, string_agg(DISTINCT license, ',' ORDER BY license) AS licenses, count(*) AS n_matches FROM hits GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_known, 0) AS n_known, coalesce(ids, '') AS ids, coalesce(licenses, '') AS licenses, coalesce(n_matches, 0) AS n_matches
FROM documents d LEFT JOIN per ON d.doc_id = per.doc_id LEFT JOIN lic ON d.doc_id = lic.doc_id
"""


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.dedup_lines(documents(spark, sf_dir).select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


OP2_SQL = """
WITH lines AS (
  SELECT doc_id, u.pos, u.line,
         translate(trim(u.line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents) d,
       LATERAL (SELECT unnest(d.parts) AS line, unnest(range(len(d.parts))) AS pos) u),
keys AS (SELECT key, min(doc_id) AS first_doc FROM lines WHERE length(key) >= 10 GROUP BY key),
marked AS (SELECT l.doc_id, l.pos, l.line, coalesce(l.doc_id > k.first_doc, false) AS gone
           FROM lines l LEFT JOIN keys k ON l.key = k.key AND length(l.key) >= 10)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""


def op7_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = fresh_folder(spark, "token-store")
    token_store.write_store(documents(spark, sf_dir), folder, tokenizer("byte_bpe_50k.json"))
    return token_store.read_digests(spark, folder).select("doc_id", "start", "n_tokens", "ids_crc32")


def op8_backoff_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = ngram_lm.score_documents(documents(spark, sf_dir))
    return out.select("doc_id", "n_words", F.round("log_score", 4).alias("log_score"), F.round("mean_log_score", 6).alias("mean_log_score"))


def op9_flac(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flac.decode_features(flac.encode_texts(documents(spark, sf_dir)))


def op10_fm_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = fm_index.find_phrases(documents(spark, sf_dir).select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))
    return out.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"), "contaminated", F.size("spans").cast("long").alias("n_spans"))


OP10_SQL = r"""
WITH dw AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
bw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
pats AS (
  SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(w[i:i + least(13, len(w)) - 1], ' ') AS p
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS i FROM bw WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM pats),
places AS (
  SELECT doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') AS p
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM dw, sizes WHERE len(w) >= n)),
found AS (SELECT doc_id, places.n, i, item_id FROM places JOIN pats ON places.p = pats.p AND places.n = pats.n),
hit AS (SELECT doc_id, count(DISTINCT k) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS k FROM found) GROUP BY doc_id),
runs AS (
  SELECT doc_id, count(*) FILTER (WHERE prev IS NULL OR prev < k - 1) AS n_spans
  FROM (SELECT doc_id, k, lag(k) OVER (PARTITION BY doc_id ORDER BY k) AS prev
        FROM (SELECT DISTINCT doc_id, unnest(range(i, i + n)) AS k FROM found)) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS listed
          FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM found) GROUP BY doc_id)
SELECT d.doc_id, len(w) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(listed, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated,
       CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans
FROM dw d LEFT JOIN hit ON d.doc_id = hit.doc_id LEFT JOIN items ON d.doc_id = items.doc_id LEFT JOIN runs ON d.doc_id = runs.doc_id
"""


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    out = language_id.identify(docs, language_id.fit(docs), ["doc_id", "text"])
    return out.select("doc_id", language_id.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "rejected")


def op4_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_minhash.near_duplicates(documents(spark, sf_dir))


def op5_html_template(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_template.extract_pages(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(bpe.encode_documents(documents(spark, sf_dir), tokenizer("byte_bpe_50k.tiktoken")))


def queries() -> dict:
    return {"op1_license_scan": op1_license_scan, "op2_line_dedup": op2_line_dedup, "op3_language_id": op3_language_id, "op4_order_minhash": op4_order_minhash, "op5_html_template": op5_html_template, "op6_byte_bpe": op6_byte_bpe, "op7_token_store": op7_token_store, "op8_backoff_lm": op8_backoff_lm, "op9_flac": op9_flac, "op10_fm_decontamination": op10_fm_decontamination}


def oracle_sql() -> dict[str, str]:
    return {"op1_license_scan": op1_sql(), "op2_line_dedup": OP2_SQL, "op10_fm_decontamination": OP10_SQL}
