"""The queries of this subpackage and, where SQL can express them, their DuckDB equivalents."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_WORDS = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+')"

NEAR = f"""
WITH RECURSIVE w AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 2 THEN [ws[1]]
         ELSE list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1]) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
pair AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM pair JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
edge AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, e.b FROM reach r JOIN edge e ON r.b = e.a),
c AS (SELECT a AS doc_id, min(b) AS component_id FROM reach GROUP BY 1)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id, d.doc_id = c.component_id AS kept
FROM documents d JOIN c USING (doc_id) LEFT JOIN n USING (doc_id)
"""


_ALNUM = "list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+'), lambda w: w <> '')"
_FIVE = "CASE WHEN len(ws) < 5 THEN [] ELSE list_transform(range(1, len(ws) - 3), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] || ' ' || ws[i + 3] || ' ' || ws[i + 4]) END"

LEAKS = f"""
WITH dw AS (SELECT doc_id, {_ALNUM} AS ws FROM documents), iw AS (SELECT item_id, {_ALNUM} AS ws FROM benchmark),
d AS (SELECT DISTINCT doc_id, unnest({_FIVE}) AS g FROM dw), i AS (SELECT DISTINCT item_id, unnest({_FIVE}) AS g FROM iw),
n AS (SELECT item_id, count(*) AS n FROM i GROUP BY 1)
SELECT doc_id, item_id, count(*) AS shared, any_value(n) AS item_shingles
FROM d JOIN i USING (g) JOIN n USING (item_id) GROUP BY 1, 2 HAVING 100 * count(*) >= 80 * any_value(n)
UNION ALL SELECT doc_id, item_id, 1, 1 FROM iw JOIN dw ON len(iw.ws) BETWEEN 1 AND 4 AND len(dw.ws) >= len(iw.ws)
  AND contains(' ' || array_to_string(dw.ws, ' ') || ' ', ' ' || array_to_string(iw.ws, ' ') || ' ')
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    import corpus_pipeline
    from graphshard.llm import ann, classlm, decontaminate, language, licenses, near, packing, quality, secrets, toxicity

    return {
        "op1_license_scan": licenses.op1_license_scan,
        "op2_packing": packing.op2_packing,
        "op3_toxicity": toxicity.op3_toxicity,
        "op4_decontamination": decontaminate.op4_decontamination,
        "op5_near_dedup": near.op5_near_dedup,
        "op6_secret_scan": secrets.op6_secret_scan,
        "op7_class_lm": classlm.op7_class_lm,
        "op8_language_id": language.op8_language_id,
        "op9_nearest": ann.op9_nearest,
        "op10_quality": quality.op10_quality,
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    return {"op5_near_dedup": NEAR, "op4_decontamination": LEAKS}
