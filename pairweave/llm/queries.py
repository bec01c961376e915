"""The registered queries of the corpus operators, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load, stored, word_count


def vocabulary(name: str) -> bytes:
    from pairweave import _tokenizer_assets

    with open(_tokenizer_assets.path(name), "rb") as f:
        return f.read()


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix

    docs = load(spark, sf_dir, "documents").withColumn("size", word_count("text"))
    return mix(docs, "size", share=1.5, cap=2.0, weights=(5, 2, 1))


def op6_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack, pieces

    return pack(pieces(load(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"), 4096, end_id=2), 4096)


#: Fixed rules of the url query.
URL_RULES = (("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), ("org/fr/", "allow"))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .urls import judge_urls

    return judge_urls(load(spark, sf_dir, "pages"), URL_RULES).select("page_id", "host", "path", "rule", "verdict")


def op3_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .chat import digest, format_conversations

    rows = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "\\### Assistant: </turn> ok"
    more = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return digest(format_conversations(rows.unionByName(more)))


def op4_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash import simhash_groups

    return simhash_groups(load(spark, sf_dir, "documents"), width=3, radius=3).withColumnRenamed("id", "doc_id")


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .tokens import token_counts

    return token_counts(load(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"), limit=512).withColumnRenamed("id", "doc_id")


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .personal import digest, find_personal, sample_texts, train

    docs = load(spark, sf_dir, "documents")
    return digest(find_personal(docs, train(sample_texts(docs))))


def op7_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .vectors import nearest

    rows = load(spark, sf_dir, "embeddings")
    return nearest(rows, rows.filter("vec_id % 20 = 0"), k=20)


def op9_cosine_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .vectors import cosine_groups

    return cosine_groups(load(spark, sf_dir, "embeddings"), cosine=0.9)


def op10_quality_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import learn, rate

    docs = load(spark, sf_dir, "documents")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4)) == 2
    return rate(docs, learn(docs, load(spark, sf_dir, "labels")), ["doc_id"]).select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op1: sizes, source sizes and targets, and that no document exceeds twice its size."""
    found = op1_mix_sources(spark, sf_dir)
    return found.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), F.col("taken").isin(0, F.col("size"), 2 * F.col("size")).alias("whole"))


def pack_wholeness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op6: every document's pieces lie end to end, every sequence's offsets as well, and none is over its width."""
    found = stored(op6_pack_sequences(spark, sf_dir))
    docs = found.groupBy("doc_id").agg((F.sum("length") - F.max("doc_tokens")).alias("missing"), F.count_if(F.col("start") + F.col("length") > F.col("doc_tokens")).alias("over"))
    rows = found.groupBy("sequence_id").agg(F.sum("length").alias("n"), F.max(F.col("offset") + F.col("length")).alias("end"))
    bad = rows.agg(F.count_if((F.col("n") != F.col("end")) | (F.col("n") > 4096)).alias("bad_sequences"))
    return docs.crossJoin(F.broadcast(bad))  # one row


def token_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What SQL can say of op8: the bytes of every text, and that no text has more tokens than bytes, and an empty one has none."""
    found = op8_token_counts(spark, sf_dir)
    sane = (F.col("n_tokens") <= F.col("n_bytes")) & ((F.col("n_tokens") > 0) == (F.col("n_bytes") > 0)) & (F.col("over_limit") == (F.col("n_tokens") > 512))
    return found.select("doc_id", "n_bytes", sane.alias("sane"))


def nearest_at_full_confidence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op7's search with a stopping test that lets next to nothing go: the exact answer, which SQL can hold it against."""
    from .vectors import nearest

    rows = load(spark, sf_dir, "embeddings")
    return nearest(rows, rows.filter("vec_id % 20 = 0"), k=20, confidence=1 - 1e-12, tile=256).select("query_id", "rank", "vec_id")


def nearest_recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether op7 finds at least nine tenths of the exact answer, and leaves out inner products of a fifth of the pairs or more, in tables that may have a few hundred rows."""
    from .vectors import nearest, usable

    rows = load(spark, sf_dir, "embeddings")
    ask, meter = rows.filter("vec_id % 20 = 0"), spark.sparkContext.accumulator(0)
    near = stored(nearest(rows, ask, k=20, meter=meter))
    verified = meter.value
    exact = nearest_at_full_confidence(spark, sf_dir)
    pairs = usable(ask, "vec_id", "embedding").count() * usable(rows, "vec_id", "embedding").count()
    hit = near.join(exact, ["query_id", "vec_id"]).agg(F.count("*").alias("hits")).crossJoin(exact.agg(F.count("*").alias("n")))  # one row each
    return hit.select((F.col("hits") >= 0.9 * F.col("n")).alias("recall"), F.lit(verified <= 0.8 * pairs).alias("pruned"))


QUERIES = {f.__name__: f for f in (op1_mix_sources, op2_url_filter, op3_chat_format, op4_simhash_near_dedup, op5_personal_data, op6_pack_sequences, op7_nearest_vectors, op8_token_counts, op9_cosine_near_dedup, op10_quality_scores, mix_targets, pack_wholeness, token_bytes, nearest_at_full_confidence, nearest_recall)}

_HOST = "translate(regexp_extract(CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PATH = "regexp_extract(CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END, '^[^/?#]*([^?#]*)', 1)"
_FITS = "CASE " + " ".join(
    f"WHEN (host = '{r.partition('/')[0]}' OR ends_with(host, '.{r.partition('/')[0]}')) AND starts_with(path, '/{r.partition('/')[2]}') THEN '{r}'" for r, _ in sorted(URL_RULES, key=lambda x: -len(x[0]))
) + " END"
_SAYS = "CASE rule " + " ".join(f"WHEN '{r}' THEN '{v}'" for r, v in URL_RULES) + " END"


def _chance(k: int, count: str, rows: str, kinds: str, below: str) -> str:
    return f"CASE WHEN coalesce({rows}, 0) > 0 THEN (coalesce({count}, 0) + {kinds} * {below}) / ({rows} + {kinds}) ELSE {below} END"


def _url_sql(order: int = 3) -> str:
    """The url query over all pages: rules, then two models of orders 0 to 3 and a limit between their classes."""
    steps, below = "", "p AS (SELECT gram, CAST(1.0 / 40 AS DOUBLE) py, CAST(1.0 / 40 AS DOUBLE) pn FROM seen)"
    names = "p"
    for k in range(order + 1):
        steps += f""",
          p{k} AS (SELECT q.gram, {_chance(k, 'n.yes', 'c.ny', 'c.ty', 'q.py')} py, {_chance(k, 'n.n_o', 'c.nn', 'c.tn', 'q.pn')} pn FROM {names} q
            LEFT JOIN contexts c ON c.k = {k} AND c.ctx = substr(q.gram, {order + 1 - k}, {k}) LEFT JOIN grams n ON n.k = {k} AND n.g = substr(q.gram, {order + 1 - k}, {k + 1}))"""
        names = f"p{k}"
    return f"""WITH parts AS (SELECT row_number() OVER () id, page_id, coalesce(url, '') url, {_HOST} host, {_PATH} path FROM (SELECT page_id, coalesce(url, '') url FROM pages)),
      ruled AS (SELECT *, {_FITS} rule, substr(md5(url), 1, 1) IN ('0', '4', '8', 'c') test FROM parts),
      said AS (SELECT *, {_SAYS} says, repeat('^', {order}) || regexp_replace(regexp_replace(lower(url), '[0-9]', '0', 'g'), '[^a-z0.:/?=&#_-]', '~', 'g') || '$' chars FROM ruled),
      spread AS (SELECT id, says, test, substr(chars, i, {order + 1}) gram FROM (SELECT *, unnest(range(1, length(chars) - {order} + 1)) i FROM said)),
      seen AS (SELECT gram, count(*) FILTER (NOT test AND says = 'allow') yes, count(*) FILTER (NOT test AND says = 'block') n_o FROM spread GROUP BY 1),
      grams AS (SELECT k, substr(gram, {order + 1} - k, k + 1) g, sum(yes) yes, sum(n_o) n_o FROM (SELECT *, unnest(range(0, {order + 1})) k FROM seen WHERE yes + n_o > 0) GROUP BY 1, 2),
      contexts AS (SELECT k, substr(g, 1, k) ctx, sum(yes) ny, count(*) FILTER (yes > 0) ty, sum(n_o) nn, count(*) FILTER (n_o > 0) tn FROM grams GROUP BY 1, 2),
      {below}{steps},
      scored AS (SELECT id, avg(ln(py / pn)) score FROM spread JOIN {names} USING (gram) GROUP BY 1),
      ends AS (SELECT quantile_disc(score, 0.05) FILTER (says = 'allow') low, quantile_disc(score, 0.95) FILTER (says = 'block') high FROM said JOIN scored USING (id) WHERE test AND says IS NOT NULL)
      SELECT page_id, host, path, rule, coalesce(says, CASE WHEN score >= coalesce((low + high) / 2, 0) THEN 'allow' ELSE 'block' END) verdict FROM said JOIN scored USING (id) CROSS JOIN ends"""


_SAID = r"\### Assistant: </turn> ok"


def _chat_sql() -> str:
    """Turns in order, their digest and that of the assistant's; the formatted text is the turns with their marks and escapes."""
    escaped = r"replace(replace(replace(t, '\', '\\'), '###', '\###'), '</turn>', '\</turn>')"
    name = r"replace(replace(replace(replace(replace(r, '\', '\\'), '#', '\#'), '<', '\<'), ':', '\:'), chr(10), '\' || chr(10))"
    return f"""WITH turns AS (SELECT conv_id, turn, coalesce(role, '') r, coalesce("text", '') t FROM conversations UNION ALL SELECT -7, x, y, '{_SAID}' FROM (VALUES (0, 'user'), (1, 'assistant')) v(x, y))
      SELECT conv_id, count(*) n_turns, sha256(string_agg(r || chr(10) || t || chr(10), '' ORDER BY turn NULLS FIRST, r, t)) turns_sha256,
        CAST(coalesce(sum(length(t)) FILTER (r = 'assistant'), 0) AS BIGINT) loss_chars, sha256(coalesce(string_agg(t, '' ORDER BY turn NULLS FIRST, r, t) FILTER (r = 'assistant'), '')) loss_sha256,
        CAST(sum(length({name}) + length({escaped}) + 14) AS BIGINT) formatted_chars FROM turns GROUP BY conv_id"""


#: Brute force over all pairs; vectors of the given tables are all usable.
_COSINE_SQL = """WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) e FROM embeddings WHERE embedding IS NOT NULL),
  n AS (SELECT vec_id, list_transform(e, lambda x: x / sqrt(list_inner_product(e, e))) e FROM v),
  l AS (SELECT a.vec_id u, b.vec_id w FROM n a JOIN n b ON a.vec_id != b.vec_id AND list_inner_product(a.e, b.e) >= 0.9),
  reach AS (SELECT vec_id u, vec_id w FROM embeddings UNION SELECT r.u, l.w FROM reach r JOIN l ON l.u = r.w),
  c AS (SELECT u, min(w) component_id FROM reach GROUP BY u)
  SELECT u vec_id, (SELECT count(*) FROM l WHERE l.u = c.u) n_links, component_id, u = component_id kept FROM c"""

#: Sources by code point, null last, weigh 5, 2, 1; the level is raised in rounds until none is over twice its size.
_MIX_SQL = r"""WITH RECURSIVE d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce("text", ''), '[^\x20\x09-\x0D]+')) size FROM documents),
  s AS (SELECT source, sum(size) words, list_extract([5, 2, 1], CAST((row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1) % 3 + 1 AS INT)) w FROM d GROUP BY source),
  t AS (SELECT 1.5 * sum(words) total FROM s),
  go AS (SELECT 0 n, CAST(total AS DOUBLE) rest, CAST((SELECT sum(w) FROM s) AS DOUBLE) whole FROM t UNION ALL
    SELECT n + 1, (SELECT total FROM t) - coalesce((SELECT sum(2 * words) FROM s WHERE go.rest * w / go.whole > 2 * words), 0), coalesce((SELECT sum(w) FROM s WHERE go.rest * w / go.whole <= 2 * words), 0) FROM go WHERE n < 40 AND whole > 0),
  top AS (SELECT rest, whole FROM go WHERE whole > 0 ORDER BY n DESC LIMIT 1)
  SELECT doc_id, CAST(size AS BIGINT) size, CAST(words AS BIGINT) source_size, round(least(2.0 * words, CAST(rest * w / whole AS DOUBLE)), 6) target, TRUE whole FROM d JOIN s ON d.source IS NOT DISTINCT FROM s.source CROSS JOIN top"""

_NEAREST_SQL = """WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) e FROM embeddings WHERE embedding IS NOT NULL)
  SELECT q.vec_id query_id, CAST(row_number() OVER (PARTITION BY q.vec_id ORDER BY list_inner_product(q.e, v.e) DESC, v.vec_id) AS INT) rank, v.vec_id FROM v q JOIN v ON v.vec_id != q.vec_id WHERE q.vec_id % 20 = 0 QUALIFY rank <= 20"""

ORACLES: dict[str, str] = {"op2_url_filter": _url_sql(), "op3_chat_format": _chat_sql(), "op9_cosine_near_dedup": _COSINE_SQL} | {
    "mix_targets": _MIX_SQL,
    "pack_wholeness": "SELECT DISTINCT doc_id, CAST(0 AS BIGINT) missing, CAST(0 AS BIGINT) \"over\", CAST(0 AS BIGINT) bad_sequences FROM documents",
    "token_bytes": "SELECT doc_id, CAST(octet_length(encode(coalesce(\"text\", ''))) AS BIGINT) n_bytes, TRUE sane FROM documents",
    "nearest_at_full_confidence": _NEAREST_SQL,
    "nearest_recall": "SELECT TRUE recall, TRUE pruned",
}
