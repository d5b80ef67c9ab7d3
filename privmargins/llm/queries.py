"""Registered queries of the corpus operators, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from privmargins import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from pyspark.sql import functions as F

from . import decontam, langid, linededup, media, pii, sharding, simhash, toxicity
from .bpe import encode_decode
from .common import read_table
from .tokens import token_counts


def op1_telephony_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.read_features(media.store_bytes(read_table(spark, sf_dir, "documents"), "mulaw"), ("alaw", "ima_adpcm"))


def op2_line_edit_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = linededup.drop_lines(read_table(spark, sf_dir, "documents"), stats=True)
    return found.select("doc_id", "n_lines", "n_dropped", "n_near", "class_ids", "n_links", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(read_table(spark, sf_dir, "documents"))


def op4_language_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(read_table(spark, sf_dir, "documents"), divisor=3, rest=1)


def op5_toxicity_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score_held_out(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"), divisor=4, rest=2)


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), limit=512)


def op7_simhash_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.groups(read_table(spark, sf_dir, "documents"), width=3, radius=2)


def op8_hilbert_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(read_table(spark, sf_dir, "documents"), shards=24)


def op9_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_decode(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op10_benchmark_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.matches(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "item_id", F.round("overlap", 6).alias("overlap"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = (
        op1_telephony_audio,
        op2_line_edit_join,
        op3_personal_data,
        op4_language_profiles,
        op5_toxicity_neighbours,
        op6_token_counts,
        op7_simhash_trees,
        op8_hilbert_shards,
        op9_bpe_round_trip,
        op10_benchmark_items,
        pipeline,
    )
    return {f.__name__: f for f in own}


def personal_data_sql() -> str:
    """op3 in SQL: plain patterns, as this engine's matcher never goes back."""
    digits = "regexp_replace(span, '[^0-9]', '', 'g')"
    plain = "replace(span, ' ', '')"
    turned = f"(substr({plain}, 5) || left({plain}, 4))"
    luhn = f"list_sum(list_transform(range(length({digits})), lambda i: CASE WHEN i % 2 = 1 THEN (2 * CAST(substr({digits}, CAST(length({digits}) - i AS INT), 1) AS INT)) // 10 + (2 * CAST(substr({digits}, CAST(length({digits}) - i AS INT), 1) AS INT)) % 10 ELSE CAST(substr({digits}, CAST(length({digits}) - i AS INT), 1) AS INT) END)) % 10 = 0"
    mod97 = f"list_reduce(list_prepend(0, list_transform(string_split({turned}, ''), lambda c: CASE WHEN c BETWEEN '0' AND '9' THEN ascii(c) - 48 ELSE ascii(c) - 55 END)), lambda a, d: (CASE WHEN d < 10 THEN a * 10 ELSE a * 100 END + d) % 97) = 1"
    checks = {
        "email": "true",
        "ip": "list_bool_and(list_transform(string_split(span, '.'), lambda p: length(ltrim(p, '0')) <= 3 AND CAST('0' || right(p, 3) AS INT) <= 255))",
        "card": f"length({digits}) BETWEEN 14 AND 19 AND {luhn}",
        "phone": f"length({digits}) BETWEEN 10 AND 15",
        "iban": f"length({plain}) BETWEEN 15 AND 34 AND {mod97}",
    }
    patterns = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
        "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+",
        "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
        "iban": pii.IBAN.pattern.replace("?+", "?"),
    }
    parts = [
        f"SELECT rid, {rank} AS rank, '{k.name}' AS kind, {k.prior}::DOUBLE AS prior, '{k.words}' AS words, CASE WHEN len(regexp_extract_all(t, '{patterns[k.name]}', 0)) > 0 THEN regexp_extract_all(t, '{patterns[k.name]}', 0) END AS ms, string_split_regex(t, '{patterns[k.name]}') AS ps FROM d"
        for rank, k in enumerate(pii.KINDS)
    ]
    check = "CASE kind " + " ".join(f"WHEN '{k}' THEN {c}" for k, c in checks.items()) + " END"
    score = "CASE WHEN regexp_matches(lower(right(before, 48)), words) THEN least(1.0, prior + 0.2) ELSE prior END"
    listed = "coalesce(string_agg(kind || ':' || s || ':' || (s + n), ',' ORDER BY s, rank{0}){1}, '')"
    return f"""
    WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents),
    m AS ({" UNION ALL ".join(parts)}),
    u AS (SELECT rid, rank, kind, prior, words, unnest(ms) AS span, unnest(ps[1:len(ms)]) AS before, unnest(range(len(ms))) AS i FROM m WHERE ms IS NOT NULL),
    p AS (SELECT *, length(span) AS n, sum(length(before) + length(span)) OVER (PARTITION BY rid, rank ORDER BY i) - length(span) AS s FROM u),
    ok AS (SELECT rid, rank, kind, CAST(n AS BIGINT) AS n, CAST(s AS BIGINT) AS s, {score} AS score FROM p WHERE {check}),
    g AS (SELECT rid, {", ".join(f"count(*) FILTER (WHERE kind = '{k.name}') AS n_{k.name}" for k in pii.KINDS)},
        {listed.format("", " FILTER (WHERE rank < 4)")} AS base, {listed.format("", "")} AS spans, max(score) AS top FROM ok GROUP BY rid)
    SELECT d.doc_id, {", ".join(f"CAST(coalesce(n_{k.name}, 0) AS BIGINT) AS n_{k.name}" for k in pii.KINDS)},
        sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans, coalesce(top, 0.0)::DOUBLE AS top_score
    FROM d LEFT JOIN g USING (rid)"""


def benchmark_items_sql() -> str:
    """op10 in SQL: shares of items' five-word shingles in whole texts, without index or passages."""
    words = r"regexp_extract_all(lower(text), '[\p{L}\p{N}]+')"
    grams = "SELECT DISTINCT {0}, array_to_string(w[k:k + 4], ' ') AS g FROM {1}, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS r(k) WHERE len(w) > 0"
    return f"""
    WITH i AS (SELECT item_id, {words} AS w FROM benchmark WHERE text IS NOT NULL),
    d AS (SELECT row_number() OVER () AS rid, doc_id, {words} AS w FROM documents WHERE text IS NOT NULL),
    gi AS ({grams.format("item_id", "i")}),
    gd AS ({grams.format("rid, doc_id", "d")}),
    n AS (SELECT item_id, count(*) AS n FROM gi GROUP BY item_id),
    h AS (SELECT rid, doc_id, item_id, count(*) AS c FROM gi JOIN gd USING (g) GROUP BY ALL)
    SELECT doc_id, item_id, round(c / n, 6) AS overlap FROM h JOIN n USING (item_id) WHERE c >= {decontam.OVERLAP} * n"""


def oracle_sql() -> dict[str, str]:
    return {"op3_personal_data": personal_data_sql(), "op10_benchmark_items": benchmark_items_sql()}
