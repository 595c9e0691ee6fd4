"""The thin queries opN_<name> over the given tables: each gets its rows through its operator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from jsonshape.llm import chaining, jaccard, licenses, maxent, mixing, packing, quality, sharding, topk, warc
from jsonshape.llm.common import new_path, stash, table


def tokenizer_file() -> str:
    from jsonshape import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables have no file names: a document's path is its source, its thousand and its hundred; those with a
    notice of their own speak for their directory."""
    path = F.concat_ws("/", F.coalesce("source", F.lit("")), F.floor(F.col("doc_id") / 1000), F.floor(F.col("doc_id") / 100), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    docs = table(spark, sf_dir, "documents").select("doc_id", path.alias("path"), "text")
    scanned = stash(licenses.scan(docs, keep=("doc_id", "path")), "licenses")  # read three times
    out = licenses.inherit(scanned, speaks=F.lit(True))
    return out.select("doc_id", "path", "license", "origin", "cosine", "levels_up")


def op2_maxent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maxent.score(table(spark, sf_dir, "documents"))


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), tokenizer_file, end_id=2, window=4096)


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.taken_words(mixing.mix(table(spark, sf_dir, "documents"))).select("doc_id", "size", "source_size", "target", "taken", "pieces")


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.shard(table(spark, sf_dir, "documents"), shards=8)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("slot").cast("long"), F.lit(None).cast("int").alias("grown_shard"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = new_path(spark, "warc")
    warc.write(warc.captures(table(spark, sf_dir, "pages"), min_bytes=0), path)
    return warc.page_digests(warc.assemble(stash(warc.read(spark, path), "records")))


def op7_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, k=5)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.assess(table(spark, sf_dir, "documents"))
    names = {"n_words": "_q_words", "word_chars": "_q_word_chars", "n_symbols": "_q_symbols", "n_dup_lines": "_q_dup_lines", "n_repeat_words": "_q_repeat_words", "base_failed": "_q_base_failed", "kept": "_q_kept", "removed_words": "_q_removed"}
    return out.select("doc_id", *[F.col(v).alias(k) for k, v in names.items()])


def op9_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.link(table(spark, sf_dir, "documents"), k=3, percent=90)


def op10_chaining(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chaining.passages(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_licenses, op2_maxent, op3_packing, op4_mixing, op5_sharding, op6_warc, op7_topk, op8_quality, op9_jaccard, op10_chaining)}
_WORD, _SPACE = r"[^\x20\x09-\x0D]+", r"[\x20\x09-\x0D]+"
#: For the operators that SQL can express; the others are held against brute-force versions in tests/llm.
ORACLES: dict[str, str] = {
    "op6_warc": """WITH d AS (SELECT page_id, coalesce(html, '') AS t, sha1(coalesce(html, '')) AS h, min(page_id) OVER (PARTITION BY coalesce(html, '')) AS first FROM pages)
      SELECT page_id, octet_length(encode(t))::BIGINT AS payload_bytes,
        array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', (((('0x' || substr(h, (i // 4) * 5 + 1, 5))::INT >> (5 * (3 - i % 4))::INT) & 31) + 1), 1)), '') AS payload_digest,
        CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to FROM d""",
    "op7_topk": """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 256)::BIGINT) AS e FROM embeddings WHERE embedding IS NOT NULL),
      p AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda t: t[1] * t[2]))::BIGINT AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
      SELECT query_id, rank, vec_id, score FROM (SELECT *, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INT AS rank FROM p) WHERE rank <= 5""",
    "op8_quality": f"""WITH d AS (SELECT doc_id, source AS host, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '{_WORD}') AS w FROM documents),
      l AS (SELECT doc_id, host, t, unnest(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{_WORD}'))) AS line FROM d),
      m AS (SELECT doc_id, host, t, line, lower(regexp_replace(regexp_replace(line, '^{_SPACE}|{_SPACE}$', '', 'g'), '{_SPACE}', ' ', 'g')) AS norm, len(regexp_extract_all(line, '{_WORD}')) AS n FROM l),
      bad AS (SELECT c.host, c.norm FROM (SELECT host, norm, count(DISTINCT t) AS k FROM m GROUP BY ALL) c JOIN (SELECT host, count(DISTINCT t) AS texts FROM d GROUP BY host) h
        ON c.host IS NOT DISTINCT FROM h.host WHERE k > {quality.MIN_TEXTS} AND k > {quality.LINE_SHARE} * texts),
      gone AS (SELECT doc_id, sum(n)::BIGINT AS removed FROM m JOIN bad b ON m.host IS NOT DISTINCT FROM b.host AND m.norm = b.norm GROUP BY doc_id),
      dup AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n FROM m GROUP BY doc_id),
      runs AS (SELECT doc_id, i, s, count(*) OVER (PARTITION BY doc_id, s) AS c FROM (SELECT doc_id, i, array_to_string(w[i:i + 4], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM d WHERE len(w) >= 5))),
      rep AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM runs, range(5) x(k) WHERE c > 1 GROUP BY doc_id),
      out AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars, (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
        coalesce(dup.n, 0) AS n_dup_lines, coalesce(rep.n, 0) AS n_repeat_words, coalesce(removed, 0) AS removed_words FROM d LEFT JOIN dup ON d.doc_id = dup.doc_id LEFT JOIN rep ON d.doc_id = rep.doc_id LEFT JOIN gone ON d.doc_id = gone.doc_id)
      SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
        NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AND n_words - removed_words >= {quality.KEEP_SHARE} * n_words AS kept, removed_words FROM out""",
}
