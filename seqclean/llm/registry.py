"""The operators' queries at production parameters, and their oracle SQL."""

from __future__ import annotations

from seqclean import _tokenizer_assets

from .bpe_chunks import bpe_digests
from .common import table
from .decontaminate import contaminated_pairs
from .hamming_search import embedding_topk
from .language_id import identify_languages
from .ngram_jaccard import ngram_jaccard_join
from .pii_surrogates import replace_pii
from .quality import rank_quality
from .token_counts import token_counts
from .url_filter import judge_urls
from .warc_zstd import archive_round_trip

#: The key of the surrogates in queries and tests; a deployment passes its own secret.
SURROGATE_KEY = "not-a-secret"

# URL rules of the query (fixed values).
URL_RULES = [("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block")]
# Sites listed as canonical URLs in the query (fixed values).
LISTED_NAMES = ["adult-x", "casino-win", "cheap-pills", "spam-farm"]
LISTED_URLS = [f"{name}.example.{top}/" for name in LISTED_NAMES for top in ("com", "net", "org")]


def op1_pii_surrogates(spark, sf_dir):
    """Personal data in all documents replaced by keyed surrogates."""
    return replace_pii(table(spark, sf_dir, "documents"), SURROGATE_KEY).select("doc_id", "text", "n_entities")


def op2_decontaminate(spark, sf_dir):
    """Documents that hold 80 % of a benchmark item's 5-word shingles."""
    return contaminated_pairs(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_language_id(spark, sf_dir):
    return identify_languages(table(spark, sf_dir, "documents"))


def op4_quality(spark, sf_dir):
    return rank_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_hamming_topk(spark, sf_dir):
    """Ten nearest 64-bit sign codes of every 20th vector."""
    return embedding_topk(table(spark, sf_dir, "embeddings"))


def op6_token_counts(spark, sf_dir):
    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op7_url_filter(spark, sf_dir):
    rules = spark.sql(f"SELECT * FROM VALUES {', '.join(map(str, URL_RULES))} AS r(host, path, verdict)")
    listed = spark.sql(f"SELECT * FROM VALUES {', '.join(repr(u) for u in LISTED_URLS)} AS l(key)")
    return judge_urls(table(spark, sf_dir, "pages"), rules, listed)


def op8_bpe_chunks(spark, sf_dir):
    return bpe_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op9_warc(spark, sf_dir):
    return archive_round_trip(table(spark, sf_dir, "pages"))


def op10_ngram_jaccard(spark, sf_dir):
    """Near copies of whole documents: 3-word shingles, similarity 0.9."""
    return ngram_jaccard_join(table(spark, sf_dir, "documents"), n=3, num=90, den=100)


QUERIES = {
    f.__name__: f
    for f in (
        op1_pii_surrogates, op2_decontaminate, op3_language_id, op4_quality, op5_hamming_topk,
        op6_token_counts, op7_url_filter, op8_bpe_chunks, op9_warc, op10_ngram_jaccard,
    )
}

_WORDS = r"list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{M}\p{N}]+'), lambda w: w <> '')"
_LISTED = ", ".join(f"('{u.rstrip('/')}')" for u in LISTED_URLS)

ORACLE_SQL: dict[str, str] = {
    "op2_decontaminate": f"""
        WITH item_words AS (SELECT item_id, {_WORDS} AS w FROM benchmark WHERE item_id IS NOT NULL),
        items AS (
            SELECT DISTINCT item_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
                WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM item_words),
        sizes AS (SELECT item_id, count(*) AS n_item FROM items GROUP BY item_id),
        doc_words AS (SELECT doc_id, {_WORDS} AS w FROM documents WHERE doc_id IS NOT NULL AND text IS NOT NULL),
        lengths AS (SELECT unnest(range(1, 6)) AS k),
        shingles AS (
            SELECT DISTINCT doc_id, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i:i + k - 1], ' '))) AS s
            FROM doc_words, lengths WHERE len(w) >= k AND (k = 5 OR k IN (SELECT len(w) FROM item_words)))
        SELECT doc_id, item_id, count(*) AS n_shared, n_item
        FROM shingles JOIN items USING (s) JOIN sizes USING (item_id)
        GROUP BY doc_id, item_id, n_item HAVING 100 * count(*) >= 80 * n_item""",
    "op5_hamming_topk": """
        WITH codes AS (
            SELECT vec_id AS id, list_reduce(list_transform(embedding, lambda x: CASE WHEN x > 0 AND NOT isnan(x) THEN '1' ELSE '0' END), lambda a, b: a || b)::BIT AS code
            FROM embeddings WHERE vec_id IS NOT NULL AND len(embedding) = 64),
        pairs AS (
            SELECT q.id AS query_id, b.id AS neighbor_id, CAST(bit_count(xor(q.code, b.code)) AS INTEGER) AS distance
            FROM codes q JOIN codes b ON q.id <> b.id WHERE q.id % 20 = 0)
        SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY distance, neighbor_id) AS INTEGER) AS rank, neighbor_id, distance
        FROM pairs QUALIFY rank <= 10""",
    "op7_url_filter": f"""
        WITH parts AS (
            SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
        named AS (
            SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                regexp_extract(substr(rest, length(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*') AS path FROM parts),
        rules(h, p, v) AS (VALUES {", ".join(str(r) for r in URL_RULES)}),
        fits AS (
            SELECT page_id, arg_max(h || p, (length(h || p), length(h))) AS rule, arg_max(v, (length(h || p), length(h))) AS v
            FROM named JOIN rules ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) GROUP BY page_id),
        listed(site) AS (VALUES {_LISTED})
        SELECT n.page_id, host, path, rule, CASE WHEN rule IS NOT NULL THEN v
            WHEN EXISTS (SELECT 1 FROM listed WHERE n.host = site OR ends_with(n.host, '.' || site)) THEN 'block' ELSE 'allow' END AS verdict
        FROM named n LEFT JOIN fits USING (page_id)""",
    "op9_warc": """
        WITH p AS (
            SELECT page_id, coalesce(html, '') AS html, sha1(coalesce(html, '')) AS hex FROM pages),
        d AS (
            SELECT page_id, strlen(html) AS payload_bytes,
                array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
                    1 + CAST((CAST('0x' || substr(hex, CAST(1 + 5 * (i // 4) AS INTEGER), 5) AS BIGINT) // (CASE i % 4 WHEN 0 THEN 32768 WHEN 1 THEN 1024 WHEN 2 THEN 32 ELSE 1 END)) % 32 AS INTEGER), 1)), '') AS payload_digest,
                max(page_id) OVER (PARTITION BY html) AS response FROM p)
        SELECT page_id, payload_bytes, payload_digest, CASE WHEN page_id = response THEN 'response' ELSE 'revisit' END AS record_type,
            CASE WHEN page_id <> response THEN response END AS refers_to FROM d""",
    "op10_ngram_jaccard": r"""
        WITH RECURSIVE w AS (
            SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
        s AS (
            SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 3 THEN list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' '))
                WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM w),
        n AS (SELECT w.doc_id, count(s.s) AS n_shingles FROM w LEFT JOIN s USING (doc_id) GROUP BY w.doc_id),
        links AS (
            SELECT a.doc_id AS a, b.doc_id AS b FROM s a JOIN s b ON a.s = b.s AND a.doc_id <> b.doc_id
            JOIN n x ON x.doc_id = a.doc_id JOIN n y ON y.doc_id = b.doc_id
            WHERE 100 * least(x.n_shingles, y.n_shingles) >= 90 * greatest(x.n_shingles, y.n_shingles)
            GROUP BY ALL HAVING 100 * count(*) >= 90 * (any_value(x.n_shingles) + any_value(y.n_shingles) - count(*))),
        reach(a, b) AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
        SELECT n.doc_id, n.n_shingles, coalesce(least(n.doc_id, min(reach.b)), n.doc_id) AS component_id
        FROM n LEFT JOIN reach ON reach.a = n.doc_id GROUP BY n.doc_id, n.n_shingles""",
}
