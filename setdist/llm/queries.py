"""The registered queries of this subpackage and the SQL that expresses the same."""

from __future__ import annotations

from setdist.llm.common import table
from setdist.runtime import Scratch


def _ranks():
    from setdist import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN


def op1_exact_dedup(spark, sf_dir):
    from setdist.llm.exact_dedup import exact_duplicates

    return exact_duplicates(table(spark, sf_dir, "documents"), keep="max")


def op2_token_output(spark, sf_dir):
    from setdist import _tokenizer_assets

    from setdist.llm.token_output import read_tokens, write_tokens

    path = f"{Scratch(spark, 'ids').root}/dataset"
    write_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 2, path)
    return read_tokens(spark, path, digests=True)


def op3_byte_bpe(spark, sf_dir):
    from setdist.llm.byte_bpe import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), *_ranks())


def op4_decontamination(spark, sf_dir):
    from setdist.llm.decontaminate import contamination_report

    return contamination_report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_quotation_linking(spark, sf_dir):
    from setdist.llm.quotation import record_digests

    return record_digests(table(spark, sf_dir, "conversations"))


def op6_sharding(spark, sf_dir):
    from setdist.llm.sharding import place

    return place(table(spark, sf_dir, "documents"))


def op7_quality(spark, sf_dir):
    from setdist.llm.quality import learn, scored

    docs = table(spark, sf_dir, "documents")
    return scored(docs, learn(docs, table(spark, sf_dir, "labels")))


def op8_language_id(spark, sf_dir):
    from setdist.llm.langid import predictions

    return predictions(spark, table(spark, sf_dir, "documents"))


def op9_pii(spark, sf_dir):
    from setdist.llm.pii import find

    return find(table(spark, sf_dir, "documents"))


def op10_simhash(spark, sf_dir):
    from setdist.llm.simhash import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"))


def queries():
    return {f.__name__: f for f in (op1_exact_dedup, op2_token_output, op3_byte_bpe, op4_decontamination, op5_quotation_linking, op6_sharding, op7_quality, op8_language_id, op9_pii, op10_simhash)}


_OP1 = """
SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, sha256(coalesce(d.text, '')) AS text_sha256
FROM documents d JOIN (
  SELECT coalesce(text, '') AS text, max(doc_id) AS keep_id, count(*) AS group_size FROM documents GROUP BY 1
) g ON coalesce(d.text, '') = g.text
"""

_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[0-9a-z\\x{80}-\\x{10FFFF}]+')"

_OP4 = f"""
WITH dw AS (SELECT doc_id, {_WORDS} AS w FROM documents),
iw AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
wins AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS s
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM iw WHERE len(w) > 0)
),
sizes AS (SELECT DISTINCT k FROM wins),
grams AS (
  SELECT doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') AS s
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM dw, sizes WHERE len(w) >= k)
),
found AS (SELECT g.doc_id, g.i, g.k, v.item_id FROM grams g JOIN wins v ON g.k = v.k AND g.s = v.s),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM found) GROUP BY 1),
runs AS (
  SELECT doc_id, max(n) AS longest_hit FROM (
    SELECT doc_id, p - r AS g, count(*) AS n FROM (
      SELECT doc_id, p, row_number() OVER (PARTITION BY doc_id ORDER BY p) AS r
      FROM (SELECT DISTINCT doc_id, unnest(range(i, i + k)) AS p FROM found)) GROUP BY 1, 2) GROUP BY 1
),
items AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS s FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM found) GROUP BY 1)
SELECT dw.doc_id, CAST(len(dw.w) AS BIGINT) AS n_words, coalesce(hit.n_hit, 0) AS n_hit, coalesce(items.n_items, 0) AS n_items,
  sha256(coalesce(items.s, '')) AS items_sha256, coalesce(hit.n_hit, 0) > 0 AS contaminated, coalesce(runs.longest_hit, 0) AS longest_hit
FROM dw LEFT JOIN hit USING (doc_id) LEFT JOIN items USING (doc_id) LEFT JOIN runs USING (doc_id)
"""


def oracle_sql():
    from setdist.llm.quotation import SQL

    return {"op5_quotation_linking": SQL, "op1_exact_dedup": _OP1, "op4_decontamination": _OP4}
