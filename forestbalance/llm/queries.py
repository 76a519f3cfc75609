"""The queries of the ten operators and of the pipeline, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import config_packing, covering_simhash, exact_index, language_bloom, piece_lattice, quality_forest, rendezvous, secret_novelty, token_counts, url_boost
from .common import read_table


def tokenizer_path(name: str) -> str:
    from forestbalance import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op1_covering_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = covering_simhash.near_duplicates(read_table(spark, sf_dir, "documents"))
    return found.select("doc_id", covering_simhash.hex_print().alias("fingerprint"), "component_id")


def op2_secret_novelty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_novelty.digest_columns(secret_novelty.find_secrets(read_table(spark, sf_dir, "documents").select("doc_id", "text")).drop("text"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return token_counts.count_tokens(docs, tokenizer_path("byte_bpe_50k.json"), carry=("doc_id",))


def op4_quality_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    found = quality_forest.judge_quality(docs, read_table(spark, sf_dir, "labels"), carry=("doc_id",))
    return found.select("doc_id", *quality_forest.BASE, "base_failed", "score", "kept")


def op5_exact_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = exact_index.DigestIndex(spark)
    found = index.ingest(read_table(spark, sf_dir, "documents"))
    index.drop()
    return found


def op6_url_boost(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_boost.judge_urls(read_table(spark, sf_dir, "pages"))


def op7_config_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return config_packing.pack_documents(read_table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


def op8_language_bloom(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_bloom.identify_languages(read_table(spark, sf_dir, "documents"))


def op9_piece_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_lattice.encoding_digest(read_table(spark, sf_dir, "documents"), tokenizer_path("piece_bpe_32k.model"))


def op10_rendezvous(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rendezvous.shard_records(read_table(spark, sf_dir, "documents"), [1.0] * 16, [1.0] * 17)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def base_secret_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op2 that SQL can state: the fixed patterns."""
    return op2_secret_novelty(spark, sf_dir).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256")


def base_quality_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op4 that SQL can state: the counts and the base rules."""
    return op4_quality_forest(spark, sf_dir).select("doc_id", *quality_forest.BASE, "base_failed")


def base_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op6 that SQL can state: host, path, the rule, and its verdict."""
    found = op6_url_boost(spark, sf_dir)
    return found.select("page_id", "host", "path", "rule", F.when(F.col("rule").isNotNull(), F.col("verdict")).alias("verdict"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = (op1_covering_simhash, op2_secret_novelty, op3_token_counts, op4_quality_forest, op5_exact_index, op6_url_boost, op7_config_packing, op8_language_bloom, op9_piece_lattice, op10_rendezvous)
    part = (base_secret_spans, base_quality_counts, base_url_rules)
    return {f.__name__: f for f in own + part} | {"pipeline": pipeline}


def oracle_sql() -> dict[str, str]:
    return {
        "op5_exact_index": EXACT_SQL,
        "op10_rendezvous": shards_sql(16),
        "base_secret_spans": SECRETS_SQL,
        "base_quality_counts": QUALITY_SQL,
        "base_url_rules": URLS_SQL,
    }


EXACT_SQL = r"""
    WITH d AS (
      SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents
    ), g AS (SELECT text_sha256, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY 1)
    SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM d JOIN g USING (text_sha256)"""

_WORD = r"[^\x20\x09-\x0D]+"
QUALITY_SQL = rf"""
    WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
    w AS (SELECT doc_id, t, regexp_extract_all(t, '{_WORD}') AS ws FROM d),
    lines AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d),
    dup AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines FROM lines WHERE regexp_matches(line, '{_WORD}') GROUP BY 1),
    grams AS (SELECT doc_id, unnest(range(1, len(ws) - 1)) AS i, ws FROM w WHERE len(ws) > 2),
    keyed AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS g FROM grams),
    again AS (SELECT doc_id, i FROM keyed QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1),
    rep AS (SELECT doc_id, count(DISTINCT i + k) AS n_repeat_words FROM again, (VALUES (0), (1), (2)) AS o(k) GROUP BY 1)
    SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
      length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(n_dup_lines, 0)::BIGINT AS n_dup_lines,
      coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words, len(ws) < 50 OR 100 * coalesce(n_repeat_words, 0) > 50 * len(ws) AS base_failed
    FROM w LEFT JOIN dup USING (doc_id) LEFT JOIN rep USING (doc_id)"""

_ANY = {c: f"[{c}{c.upper()}]" for c in "abcdefghijklmnopqrstuvwxyz"}
_NAMES = "|".join("".join(_ANY.get(c, c) for c in n) for n in ("password", "passwd", "secret", "token", "api_?key"))
_ASSIGN = rf"""({_NAMES})["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)"""


def _matches(kind: str, number: int, pattern: str, least: int, group: int) -> str:
    """Spans by what lies between the matches and their own lengths; no engine function gives all positions at once."""
    return rf"""
    SELECT doc_id, '{kind}' AS kind, {number} AS k, unnest(list_transform(range(1, len(m) + 1), lambda i: {{
        's': coalesce(list_sum(list_transform(between[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0),
        'n': length(m[i]), 'v': length(v[i])}})) AS span
    FROM (SELECT doc_id, regexp_extract_all(t, '{pattern}') AS m, regexp_extract_all(t, '{pattern}', {group}) AS v, string_split_regex(t, '{pattern}') AS between FROM d)
    WHERE list_max(list_transform(v, lambda x: length(x))) >= {least}"""


_KINDS = (("assign", _ASSIGN, 6, 2), ("access", "AKIA[A-Z0-9]+", 20, 0), ("hex", "[0-9a-f]+", 24, 0))
_SPANS = " UNION ALL ".join(f"SELECT doc_id, kind, k, span.s::BIGINT AS s, (span.s + span.n)::BIGINT AS e FROM ({_matches(k, i, p, n, g)}) WHERE span.v >= {n}" for i, (k, p, n, g) in enumerate(_KINDS))
SECRETS_SQL = f"""
    WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), spans AS ({_SPANS}),
    told AS (SELECT doc_id, string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, k) AS line, count(*) FILTER (kind = 'assign') AS a,
      count(*) FILTER (kind = 'access') AS c, count(*) FILTER (kind = 'hex') AS h FROM spans GROUP BY 1)
    SELECT doc_id, coalesce(a, 0)::BIGINT AS n_assign, coalesce(c, 0)::BIGINT AS n_access, coalesce(h, 0)::BIGINT AS n_hex,
      sha256(coalesce(line, '')) AS base_sha256 FROM d LEFT JOIN told USING (doc_id)"""

URLS_SQL = r"""
    WITH a AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS after FROM pages),
    b AS (SELECT page_id, after, regexp_extract(after, '^[^/?#]*') AS raw FROM a),
    p AS (SELECT page_id, translate(raw, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
      regexp_extract(substr(after, length(raw) + 1), '^[^?#]*') AS path FROM b),
    rules(verdict, rule) AS (VALUES ('block', 'com/en/'), ('allow', 'example.com/en/7'), ('block', 'net/de/'), ('block', 'example.net/de/8'), ('block', 'org/es/')),
    cut AS (SELECT verdict, rule, split_part(rule, '/', 1) AS name, substr(rule, strpos(rule, '/')) AS begins FROM rules),
    fits AS (SELECT page_id, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict
      FROM p JOIN cut ON (host = name OR ends_with(host, '.' || name)) AND starts_with(path, begins) GROUP BY 1)
    SELECT page_id, host, path, rule, verdict FROM p LEFT JOIN fits USING (page_id)"""


def shards_sql(shards: int) -> str:
    """CRC-32 byte by byte with its table made from the polynomial; the winner of each set of shards by its weighted draw."""
    draw = lambda k: f"ln((('0x' || substr(md5(doc_id || '/{k}'), 1, 13))::BIGINT + 0.5) / 4503599627370496.0)"
    best = lambda n: "list_position(s[1:{0}], list_max(s[1:{0}])) - 1".format(n)
    return f"""
    WITH RECURSIVE bits(b, k, c) AS (
      SELECT i, 0, i::BIGINT FROM range(256) AS r(i)
      UNION ALL SELECT b, k + 1, xor(c // 2, CASE WHEN c % 2 = 1 THEN 3988292384 ELSE 0 END) FROM bits WHERE k < 8
    ), crc_of AS (SELECT list(c ORDER BY b) AS tab FROM bits WHERE k = 8),
    d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
    named AS (SELECT doc_id, octet_length(encode(t))::BIGINT + 1 AS size, xor(4294967295, list_reduce(
        list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(encode(t)), '..'), lambda x: ('0x' || x)::BIGINT)),
        lambda c, b: xor(c // 256, tab[(xor(c, b) % 256) + 1]))) AS text_crc32 FROM d, crc_of),
    drawn AS (SELECT *, [{", ".join(draw(k) for k in range(shards + 1))}] AS s FROM named),
    placed AS (SELECT doc_id, size, text_crc32, {best(shards)} AS shard, {best(shards + 1)} AS grown_shard,
      ('0x' || substr(md5('slot/' || doc_id || '/' || text_crc32), 1, 8))::BIGINT % 1024 AS bucket FROM drawn)
    SELECT doc_id, size, text_crc32, 'key' AS law, shard::INTEGER AS shard, (row_number() OVER (PARTITION BY shard ORDER BY bucket, doc_id, text_crc32, size) - 1)::BIGINT AS slot,
      grown_shard::INTEGER AS grown_shard FROM placed"""
