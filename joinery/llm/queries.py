"""The operators as queries over the given tables: (spark, sf_dir) to a DataFrame, and SQL where it can say the same."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinery.llm import classifier, decontaminate, jaccard, quality, repeats, secrets, tokens, urls, warc


def vocabulary(name: str) -> str:
    """The file of a public tokenizer."""
    from joinery import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_bit_packed_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = tokens.write_shards(_table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"), end_id=2)
    return tokens.read_shards(manifest).select("doc_id", "start", "n_tokens", "ids_crc32")


def op2_rule_ledger(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = quality.ledger(_table(spark, sf_dir, "documents"))
    return rows.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", (~quality.kept("failed", "v1")).alias("base_failed"), quality.kept("failed", "v2").alias("kept"), "failed")


def op2b_rule_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.ablation(quality.ledger(_table(spark, sf_dir, "documents")), "v2")


def op3_warc_dictionary(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = warc.write_archives(_table(spark, sf_dir, "pages"))
    return warc.read_archives(manifest).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op4_repeated_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.repeated_spans(_table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op5_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.pack(_table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op6_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.linked(_table(spark, sf_dir, "documents"))


def op7_trigram_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(_table(spark, sf_dir, "documents"))


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    fold = F.crc32(F.col("doc_id").cast("string")) % 5
    model = classifier.train(docs, _table(spark, sf_dir, "labels").where(fold != 0))
    return classifier.score(docs, model).select("doc_id", (fold == 0).alias("held_out"), "score", "predicted")


def op9_bm25_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.matches(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op10_url_vocabulary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(_table(spark, sf_dir, "pages"))


def queries() -> dict:
    own = {f.__name__: f for f in (op1_bit_packed_tokens, op2_rule_ledger, op2b_rule_ablation, op3_warc_dictionary, op4_repeated_strings, op5_best_fit_packing, op6_ngram_jaccard, op7_trigram_secrets, op8_quality_classifier, op9_bm25_decontamination, op10_url_vocabulary)}
    return own


_SPACE = "[\\x20\\x09-\\x0D]"
_WORDS = f"list_filter(regexp_split_to_array(coalesce(text, ''), '{_SPACE}+'), lambda w: w <> '')"


def _ledger_sql(source: str = "documents") -> str:
    """One row per document with the measurements, by exploding windows instead of comparing them in the row."""
    return f"""
    split_docs AS (
      SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t, {_WORDS} AS ws,
             list_filter(string_split(coalesce(text, ''), chr(10)), lambda l: regexp_matches(l, '[^\\x20\\x09-\\x0D]')) AS ls
      FROM {source}),
    windows AS (
      SELECT r, i, array_to_string(ws[i:i + 4], ' ') AS g FROM (SELECT r, ws, unnest(range(1, len(ws) - 3)) AS i FROM split_docs WHERE len(ws) >= 5)),
    again AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS c FROM windows) WHERE c > 1),
    covered AS (SELECT r, count(DISTINCT i + k) AS n FROM again, range(0, 5) AS s(k) GROUP BY r),
    measured AS (
      SELECT d.r, doc_id, t, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars,
             length(t) - length(translate(t, '#*$%&|<>', '')) AS n_symbols,
             len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(n, 0) AS n_repeat_words,
             len(ls) AS n_lines, length(t) - length(translate(t, '!', '')) AS n_exclaims
      FROM split_docs d LEFT JOIN covered c ON d.r = c.r),
    ledger AS (
      SELECT *, {' + '.join(f'(CASE WHEN {fails} THEN {quality.BIT[name]} ELSE 0 END)' for name, fails in quality.RULES)} AS failed FROM measured)"""


def oracle_sql() -> dict[str, str]:
    rule = "CASE " + "".join(
        f"WHEN (host = '{host}' OR ends_with(host, '.{host}')) AND starts_with(path, '{path}') THEN '{verdict} {host}{path}' "
        for verdict, host, path in sorted(urls.HOST_RULES, key=lambda r: -len(r[1] + r[2]))
    ) + "END"
    bounded = lambda t: f"regexp_matches(low, '(^|[^a-z0-9]){t}([^a-z0-9]|$)')"
    count = lambda terms: " + ".join(f"{bounded(t)}::INT" for t in terms)
    occurrences = " + ".join(f"len(list_filter(range(1, length(low) + 1), lambda k: low[k:k + {len(t) - 1}] = '{t}' AND NOT regexp_matches(low[k - 1:k - 1], '[a-z0-9]') AND NOT regexp_matches(low[k + {len(t)}:k + {len(t)}], '[a-z0-9]')))" for t in urls.STRICT_TERMS)
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return {
        "op2_rule_ledger": f"WITH {_ledger_sql()} SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, failed & {quality.mask('v1')} <> 0 AS base_failed, failed & {quality.mask('v2')} = 0 AS kept, failed FROM ledger",
        "op2b_rule_ablation": f"WITH {_ledger_sql()} " + " UNION ALL ".join(f"SELECT '{r}' AS rule, count(*) FILTER (failed & {quality.BIT[r]} <> 0) AS n_failed, count(*) FILTER (failed & {quality.mask('v2')} = {quality.BIT[r]}) AS n_only, count(*) FILTER (failed & {quality.mask('v2', r)} = 0) AS n_kept_without FROM ledger" for r in quality.POLICIES["v2"]),
        "op3_warc_dictionary": """
            WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b, sha1(coalesce(html, '')) AS h FROM pages),
            bits AS (SELECT page_id, octet_length(b) AS n, min(page_id) OVER (PARTITION BY h) AS first_id,
                            array_to_string(list_transform(regexp_extract_all(h, '.'), lambda c: right(bin(('0x' || c)::INT + 16), 4)), '') AS s FROM p)
            SELECT page_id, n AS payload_bytes,
                   array_to_string(list_transform(range(0, 32), lambda k: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + list_sum(list_transform(range(0, 5), lambda j: (substr(s, 5 * k + j + 1, 1) = '1')::INT * (16 >> j::INT)))::INT, 1)), '') AS payload_digest,
                   CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
                   CASE WHEN page_id <> first_id THEN first_id END AS refers_to FROM bits""",
        "op10_url_vocabulary": f"""
            WITH rest AS (SELECT page_id, url, translate(coalesce(url, ''), '{upper}', '{lower}') AS low,
                          CASE WHEN contains(url, '://') THEN regexp_extract(substr(url, strpos(url, '://') + 3), '^[^?#]*') ELSE '' END AS r FROM pages),
            parts AS (SELECT page_id, low, translate(regexp_extract(r, '^[^/]*'), '{upper}', '{lower}') AS host, substr(r, 1 + length(regexp_extract(r, '^[^/]*'))) AS path FROM rest),
            ruled AS (SELECT *, {rule} AS hit, {occurrences} AS n_strict, {count(urls.SOFT_TERMS)} AS n_soft FROM parts)
            SELECT page_id, host, path, split_part(hit, ' ', 2) AS rule,
                   CASE WHEN hit IS NOT NULL THEN split_part(hit, ' ', 1) WHEN n_strict > 0 OR n_soft >= {urls.SOFT_LIMIT} THEN 'block' ELSE 'allow' END AS verdict,
                   n_strict::INT AS n_strict, n_soft::INT AS n_soft FROM ruled""",
    }
