"""Registered queries: every method, variant, baseline and measure on the given tables, with DuckDB twins.

Stand-ins: V is ``embeddings`` (64 dimensions), D ``documents``, P ``pages``, F numeric columns of ``lineitem`` and
``part``, Q ``benchmark``.  All index methods share the brute-force answer as their twin: each is exact on codes.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitnear.functions import codes as C
from bitnear.operators import baselines, encoders, index, join, knn, maintenance, packed, scaleup, search, topics
from bitnear.plans import metrics, partition
from bitnear.sources.staging import staged
from bitnear.sources.tables import load
from bitnear.streaming import select as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
H = 3
K = 10
K_SELECT = 50
TOPICS = 250


def registered(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def add(query: Query) -> Query:
        QUERIES[name] = query
        if oracle is not None:
            ORACLES[name] = oracle
        return query

    return add


# --- inputs


def v_codes(spark: SparkSession, sf_dir: str, bits: int = 16) -> DataFrame:
    df = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    return encoders.encode_projection(df, "embedding", bits, 64).select(F.col("vec_id").alias("id"), "code")


def f_codes(spark: SparkSession, sf_dir: str, bits: int = 16) -> DataFrame:
    cols = {"l_quantity": 50.0, "l_extendedprice": 100000.0, "l_discount": 0.1, "l_tax": 0.08}
    df = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", *cols])
    return encoders.encode_features(df, cols, bits).select((F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("id"), "code")


def d_codes(spark: SparkSession, sf_dir: str, bits: int = 60) -> DataFrame:
    df = load(spark, sf_dir, "documents", ["doc_id", "text"])
    return encoders.encode_text(df, "text", bits).select(F.col("doc_id").alias("id"), "code")


def every_fiftieth(df: DataFrame) -> DataFrame:
    """The rows whose id is divisible by 50, as queries: they grow with the table, so no side of their joins is sent."""
    return df.where("id % 50 = 0")


def asked(codes: DataFrame) -> DataFrame:
    return every_fiftieth(codes).select(F.col("id").alias("query_id"), "code").distinct()


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return knn.quantised_vectors(load(spark, sf_dir, "embeddings", ["vec_id", "embedding"]), "vec_id", "embedding")


# --- SQL of the inputs

_QUANT = """quant AS (
    SELECT vec_id AS id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 1048576 + 0.5) AS BIGINT)) AS q
    FROM embeddings WHERE embedding IS NOT NULL)"""


def _weights(bits: int, dims: int, seed: int = 1) -> str:
    return f"""weights AS (
    SELECT b, list(w ORDER BY d) AS w FROM (
        SELECT b, d, ('0x' || substr(md5('{seed}:' || b || ':' || d), 1, 15))::BIGINT % 129 - 64 AS w
        FROM range({bits}) t(b), range({dims}) s(d)) GROUP BY b)"""


def _codes_from(quant: str, bits: int, dims: int, seed: int = 1) -> str:
    return f"""{quant}, {_weights(bits, dims, seed)}, codes AS (
    SELECT id, sum(CASE WHEN list_sum(list_transform(range(1, {dims + 1}), lambda i: q[i] * w[i])) > 0
        THEN 1::{'BIGINT' if bits < 63 else 'HUGEINT'} << ({bits - 1} - b)::INTEGER ELSE 0 END)::{'BIGINT' if bits < 63 else 'HUGEINT'} AS code
    FROM (SELECT *, row_number() OVER () AS rn FROM quant), weights GROUP BY rn, id)"""


def _v(bits: int = 16) -> str:
    return _codes_from(_QUANT, bits, 64)


_F_QUANT = """quant AS (
    SELECT l_orderkey * 8 + l_linenumber AS id,
        list_transform([l_quantity / 50.0::DOUBLE - 0.5::DOUBLE, l_extendedprice / 100000.0::DOUBLE - 0.5::DOUBLE, l_discount / 0.1::DOUBLE - 0.5::DOUBLE, l_tax / 0.08::DOUBLE - 0.5::DOUBLE],
            lambda x: CAST(floor(x * 1048576 + 0.5) AS BIGINT)) AS q
    FROM lineitem)"""

_D = """words AS (
    SELECT doc_id AS id, unnest(list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '')) AS word FROM documents
), hashed AS (
    SELECT id, ('0x' || substr(md5(word), 1, 15))::BIGINT AS h FROM words
), codes AS (
    SELECT id, sum(CASE WHEN 2 * votes > n THEN 1::BIGINT << (59 - b)::INTEGER ELSE 0 END)::BIGINT AS code FROM (
        SELECT id, b, count(*) AS n, sum((h >> (59 - b)::INTEGER) & 1) AS votes FROM hashed, range(60) t(b) GROUP BY id, b)
    GROUP BY id)"""

_ASKED = "asked AS (SELECT DISTINCT id AS query_id, code FROM codes WHERE id % 50 = 0)"
_DIST = "CAST(bit_count(xor({a}, {b})) AS INTEGER)"
_NEAR = _DIST.format(a="a.code", b="c.code")


def _select_sql(codes: str, h: int) -> str:
    return f"WITH {codes}, {_ASKED} SELECT a.query_id, c.id, {_NEAR} AS dist FROM asked a, codes c WHERE {_NEAR} <= {h}"


_SELECT_V = _select_sql(_v(), H)
_PAIR = _DIST.format(a="r.code", b="s.code")
_JOIN_V = f"WITH {_v()} SELECT r.id AS r_id, s.id AS s_id, {_PAIR} AS dist FROM codes r, codes s WHERE {_PAIR} <= {H}"


def _gray_rank_sql(x: str, bits: int) -> str:
    """Nested prefix-XOR for codes of fewer than 63 bits, so arithmetic shifts are plain."""
    shift = 1
    while shift < bits:
        x = f"xor({x}, ({x}) >> {shift})"
        shift *= 2
    return x


# --- encoders and algebra


@registered("encode_projection_16", f"WITH {_v(16)} SELECT id, code FROM codes")
def encode_projection_16(spark, sf_dir):
    return v_codes(spark, sf_dir, 16)


@registered("encode_projection_32", f"WITH {_v(32)} SELECT id, code FROM codes")
def encode_projection_32(spark, sf_dir):
    return v_codes(spark, sf_dir, 32)


@registered("encode_spectral_32")
def encode_spectral_32(spark, sf_dir):
    df = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    model = encoders.fit_spectral(partition.sample_rows(df, "vec_id", 500, "fit"), "embedding", 32)
    return model.encode(df, "embedding").select(F.col("vec_id").alias("id"), "code")


@registered("encode_text_60", f"WITH {_D} SELECT d.doc_id AS id, c.code FROM documents d LEFT JOIN codes c ON d.doc_id = c.id")
def encode_text_60(spark, sf_dir):
    return d_codes(spark, sf_dir)


@registered("encode_features_16", f"WITH {_codes_from(_F_QUANT, 16, 4)} SELECT id, code FROM codes")
def encode_features_16(spark, sf_dir):
    return f_codes(spark, sf_dir)


@registered("encode_topics")
def encode_topics(spark, sf_dir):
    """Topic mixtures of the documents, then projection codes of 16 bits."""
    found = topics.topic_vectors(load(spark, sf_dir, "documents", ["doc_id", "text"]), "doc_id", "text", TOPICS)
    return encoders.encode_projection_batched(found, "vec", 16, TOPICS).select("id", "code")


@registered("gray_rank_codes", f"WITH {_v()} SELECT id, code, {_gray_rank_sql('code', 16)} AS gray_rank, xor(code, code >> 1) AS gray_forward FROM codes")
def gray_rank_codes(spark, sf_dir):
    return v_codes(spark, sf_dir).select("id", "code", C.gray_rank("code").alias("gray_rank"), C.gray_forward("code").alias("gray_forward"))


@registered("bits_roundtrip", f"WITH {_v()} SELECT id, lpad(bin(code), 16, '0') AS bits, code AS again FROM codes")
def bits_roundtrip(spark, sf_dir):
    return v_codes(spark, sf_dir).withColumn("bits", C.code_to_bits("code", 16)).select("id", "bits", C.code_from_bits("bits").alias("again"))


@registered("pattern_distance_masks", f"WITH {_v()} SELECT id, CAST(bit_count(xor(code, 21845) & 4080) AS INTEGER) AS dist, (xor(code, 21845) & 15) = 0 AS matched FROM codes")
def pattern_distance_masks(spark, sf_dir):
    return v_codes(spark, sf_dir).select("id", C.pattern_distance("code", C.lit(4080), C.lit(21845 & 4080)).alias("dist"), C.matches("code", C.lit(15), C.lit(21845 & 15)).alias("matched"))


_QUALITY = " UNION ALL ".join(
    f"""SELECT '{name}' AS "order", count(step) AS pairs, round(avg(step), 6) AS mean_distance FROM (
    SELECT bit_count(xor(code, lag(code) OVER (ORDER BY {key}))) AS step FROM (SELECT DISTINCT code FROM codes))"""
    for name, key in (("gray_rank", _gray_rank_sql("code", 16)), ("gray_forward", "xor(code, code >> 1)"), ("plain", "code"))
)


@registered("order_quality", f"WITH {_v()} {_QUALITY}")
def order_quality(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    found = [C.order_quality(codes, order) for order in C.ORDERS]
    return found[0].unionByName(found[1]).unionByName(found[2])


# --- selects


def _select(name: str, run: Callable[[DataFrame, DataFrame], DataFrame]) -> None:
    @registered(f"select_{name}", _SELECT_V)
    def query(spark, sf_dir):
        codes = v_codes(spark, sf_dir)
        return run(codes, asked(codes))


_select("scan", lambda c, q: baselines.scan_select(c, q, H))
_select("block4", lambda c, q: baselines.block_select(c, q, 16, H, H + 1))
_select("block10", lambda c, q: baselines.block_select(c, q, 16, H, H + 2))
_select("oneflip", lambda c, q: baselines.one_flip_select(c, q, 16, H))
_select("trie", lambda c, q: search.select_batch(index.build_trie(c, 16).ready(), q, H))
_select("trie_bytes", lambda c, q: search.select_batch(index.build_trie(c, 16, stride=8).ready(), q, H))
_select("segment", lambda c, q: search.select_batch(index.build_segment(c, 16, 4).ready(), q, H))
_select("pattern", lambda c, q: search.select_batch(index.build_index(c, 16).ready(), q, H))
_select("pattern_deep", lambda c, q: search.select_batch(index.build_index(c, 16, window=4, max_depth=4).ready(), q, H))
_select("pattern_suggested", lambda c, q: search.select_batch(index.build_index(c, 16, window=index.suggest_window(c.count(), 16)).ready(), q, H))
_select("pattern_tree", lambda c, q: search.select_batch(index.build_index(c, 16, layout="tree").ready(), q, H))
_select("pattern_forward_order", lambda c, q: search.select_batch(index.build_index(c, 16, order="gray_forward").ready(), q, H))
_select("pattern_overlap", lambda c, q: search.select_batch(index.build_index(c, 16, window=8, step=4).ready(), q, H))
_select("pattern_partitioned", lambda c, q: search.select_batch(partition.build_partitioned(c, 16, partition.gray_pivots(partition.sample_rows(c, "id", 200, "r"), 4)), q, H))
_select("ball", lambda c, q: baselines.ball_select(c, q, 16, H))
_select("auto", lambda c, q: join.hamming_select(c, q, 16, H))


@registered("select_pattern_codes_only", f"WITH {_v()}, {_ASKED} SELECT DISTINCT a.query_id, c.code, {_NEAR} AS dist FROM asked a, codes c WHERE {_NEAR} <= {H}")
def select_pattern_codes_only(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return search.select_codes(index.build_index(codes, 16, leafy=False).ready(), asked(codes), H)


@registered("select_features_pattern", f"""WITH {_codes_from(_F_QUANT, 16, 4)}, {_ASKED}, heavy AS (SELECT code, count(*) AS n FROM codes GROUP BY code),
near AS (SELECT DISTINCT a.query_id, c.code, {_NEAR} AS dist FROM asked a, heavy c WHERE {_NEAR} <= 1)
SELECT query_id, dist, CAST(sum(n) AS BIGINT) AS n FROM near JOIN heavy USING (code) GROUP BY query_id, dist""")
def select_features_pattern(spark, sf_dir):
    """Answers counted by query and distance: hot codes have very many."""
    codes = f_codes(spark, sf_dir)
    heavy = staged(codes.where("code is not null").groupBy("code").agg(F.count(F.lit(1)).alias("n")), "code-counts")
    queries = staged(asked(codes.where("code is not null")), "asked")
    probes = queries.select("code").distinct().select(F.col("code").alias("query_id"), "code")
    near = search.select_codes(index.build_index(heavy.select("code"), 16, leafy=False).ready(), probes, 1)
    counted = near.join(heavy, "code").select(F.col("query_id").alias("q_code"), F.col("code").alias("near_code"), "dist", "n")
    found = queries.join(counted, F.col("code") == F.col("q_code")).select("query_id", "near_code", "dist", "n").distinct()  # an id may have several codes
    return found.groupBy("query_id", "dist").agg(F.sum("n").alias("n"))


@registered("select_text_block10", _select_sql(_D, H))
def select_text_block10(spark, sf_dir):
    codes = d_codes(spark, sf_dir)
    return baselines.block_select(codes, asked(codes.where("code is not null")), 60, H, H + 2)


@registered("select_no_match_rows", f"WITH {_v(32)}, {_ASKED}, odd AS (SELECT query_id, xor(code, 2147418112) AS code FROM asked) SELECT a.query_id, c.id, {_NEAR} AS dist FROM odd a LEFT JOIN codes c ON {_NEAR} <= {H}")
def select_no_match_rows(spark, sf_dir):
    codes = v_codes(spark, sf_dir, 32)
    odd = asked(codes).withColumn("code", F.col("code").bitwiseXOR(C.lit(2147418112)))
    return search.select_with_misses(index.build_index(codes, 32).ready(), odd, H)


@registered("select_h0", f"WITH {_v()}, {_ASKED} SELECT a.query_id, c.id, 0 AS dist FROM asked a JOIN codes c ON a.code = c.code")
def select_h0(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return baselines.exact_select(codes, asked(codes))


@registered("search_stats")
def search_stats(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return search.search_stats(index.build_pattern(codes, 16), asked(codes), H)


@registered("search_trace")
def search_trace(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return search.trace(index.build_pattern(codes, 16), asked(codes), H)


# --- joins


def _join(name: str, run: Callable[[DataFrame], DataFrame]) -> None:
    @registered(f"join_{name}", _JOIN_V)
    def query(spark, sf_dir):
        return run(v_codes(spark, sf_dir))


_join("scan", lambda c: baselines.scan_join(c, c, H))
_join("block10", lambda c: baselines.block_join(c, c, 16, H))
_join("oneflip", lambda c: baselines.one_flip_join(c, c, 16, H))
_join("index_central", lambda c: join.index_join(c, c, 16, H))
_join("pattern_leafy", lambda c: join.pattern_join(c, c, 16, H, mode="leafy"))
_join("pattern_leafless_broadcast", lambda c: join.pattern_join(c, c, 16, H, mode="leafless", attach="broadcast"))
_join("pattern_leafless_shuffle", lambda c: join.pattern_join(c, c, 16, H, mode="leafless", attach="shuffle"))
_join("pattern_sharded", lambda c: join.pattern_join(c, c, 16, H, mode="sharded"))
_join("pattern_auto", lambda c: join.pattern_join(c, c, 16, H))
_join("pattern_partitioned", lambda c: join.pattern_join(c, c, 16, H, index=partition.build_partitioned(c, 16, partition.preprocess(c, c, 200, 4).pivots)))
_join("auto", lambda c: join.hamming_join(c, c, 16, H))
_join("auto_ball", lambda c: join.hamming_join(c, c, 16, H, limits={"scan_comparisons": 0}))
_join("auto_block", lambda c: join.hamming_join(c, c, 16, H, limits={"scan_comparisons": 0, "few_queries": 0}))


@registered("join_auto_pattern", f"WITH {_v(32)} SELECT r.id AS r_id, s.id AS s_id, {_PAIR} AS dist FROM codes r, codes s WHERE {_PAIR} <= {H}")
def join_auto_pattern(spark, sf_dir):
    """The default threshold and code length of the choice: the pattern index."""
    codes = staged(v_codes(spark, sf_dir, 32), "codes")
    return join.hamming_join(codes, codes, 32, H, limits={"scan_comparisons": 0, "few_queries": 0})


@registered("selfjoin_vectors_learned")
def selfjoin_vectors_learned(spark, sf_dir):
    """The whole distributed join on vectors: code learned on a sample of both sides, pivots, build by ranges, join."""
    df = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select(F.col("vec_id").alias("id"), "embedding")
    return partition.join_vectors(df, df, "embedding", 32, H, sample_size=500, parts=4)



@registered("join_text_block10", f"WITH {_D} SELECT r.id AS r_id, s.id AS s_id, {_PAIR} AS dist FROM codes r, codes s WHERE {_PAIR} <= {H}")
def join_text_block10(spark, sf_dir):
    codes = d_codes(spark, sf_dir)
    return baselines.block_join(codes, codes, 60, H)


@registered("selfjoin_unordered", f"WITH {_v()} SELECT r.id AS r_id, s.id AS s_id, {_PAIR} AS dist FROM codes r, codes s WHERE r.id < s.id AND {_PAIR} <= {H}")
def selfjoin_unordered(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return join.hamming_join(codes, codes, 16, H, "block10", pairs="unordered")


_SIDES = "r AS (SELECT * FROM codes WHERE id % 5 = 0), s AS (SELECT * FROM codes WHERE id % 5 <> 0)"


@registered("hamming_intersect", f"WITH {_v()}, {_SIDES} SELECT id, code FROM r WHERE EXISTS (SELECT 1 FROM s WHERE {_PAIR} <= 1)")
def hamming_intersect(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return join.hamming_intersect(codes.where("id % 5 = 0"), codes.where("id % 5 != 0"), 16, 1)


@registered("hamming_except", f"WITH {_v()}, {_SIDES} SELECT id, code FROM r WHERE NOT EXISTS (SELECT 1 FROM s WHERE {_PAIR} <= 1)")
def hamming_except(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return join.hamming_except(codes.where("id % 5 = 0"), codes.where("id % 5 != 0"), 16, 1)


# --- builds

_WINDOWS = f"""placed AS (
    SELECT code, (row_number() OVER (ORDER BY {_gray_rank_sql('code', 16)}) - 1) // 8 AS win FROM (SELECT DISTINCT code FROM codes)
), patterns AS (
    SELECT win, xor(65535, xor(bit_or(code), bit_and(code))) AS pmask, bit_and(code) & xor(65535, xor(bit_or(code), bit_and(code))) AS pvalue FROM placed GROUP BY win)"""


@registered("build_pattern_windows", f"WITH {_v()}, {_WINDOWS} SELECT win, pmask, pvalue FROM patterns")
def build_pattern_windows(spark, sf_dir):
    return index.build_pattern(v_codes(spark, sf_dir), 16).windows.where("level = 0").select("win", "pmask", "pvalue")


@registered("build_pattern_nodes_0", f"WITH {_v()}, {_WINDOWS} SELECT 65535 & xor(65535, pmask) AS mask, code & xor(65535, pmask) AS value, count(*) AS freq FROM placed JOIN patterns USING (win) GROUP BY 1, 2")
def build_pattern_nodes_0(spark, sf_dir):
    return index.build_pattern(v_codes(spark, sf_dir), 16).nodes.where("level = 0").select("mask", "value", "freq")


@registered("build_pattern_edges")
def build_pattern_edges(spark, sf_dir):
    return index.build_pattern(v_codes(spark, sf_dir), 16).edges


_SEG = "SELECT {k} AS seg, (code >> {s}) & 15 AS value, code FROM (SELECT DISTINCT code FROM codes)"
_SEGS = " UNION ALL ".join(_SEG.format(k=k, s=12 - 4 * k) for k in range(4))


@registered("build_segment_nodes", f"WITH {_v()}, segs AS ({_SEGS}) SELECT 3 - seg AS level, value << (12 - 4 * seg) AS value, count(*) AS freq FROM segs GROUP BY seg, value")
def build_segment_nodes(spark, sf_dir):
    return index.build_segment(v_codes(spark, sf_dir), 16, 4).nodes.select("level", "value", "freq")


@registered("build_segment_edges", f"WITH {_v()}, segs AS ({_SEGS}) SELECT count(*) AS edges FROM (SELECT DISTINCT a.seg, a.value, b.value FROM segs a JOIN segs b ON a.code = b.code AND b.seg = a.seg + 1)")
def build_segment_edges(spark, sf_dir):
    return index.build_segment(v_codes(spark, sf_dir), 16, 4).edges.agg(F.count(F.lit(1)).alias("edges"))


@registered("build_trie_nodes", f"""WITH {_v()}, d AS (SELECT DISTINCT code FROM codes), offers AS (
    SELECT n, code >> (16 - n)::INTEGER AS prefix, (code >> (15 - n)::INTEGER) & 1 AS bit FROM d, range(16) t(n)
) SELECT (SELECT count(*) FROM d) + (SELECT count(*) FROM (SELECT 1 FROM offers GROUP BY n, prefix HAVING min(bit) <> max(bit))) AS nodes""")
def build_trie_nodes(spark, sf_dir):
    return index.build_trie(v_codes(spark, sf_dir), 16).nodes.agg(F.count(F.lit(1)).alias("nodes"))


@registered("merge_index_nodes")
def merge_index_nodes(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    local = [index.build_pattern(codes.where(F.col("id") % 2 == k), 16) for k in (0, 1)]
    return index.merge_indexes(local).nodes


@registered("merged_select", _SELECT_V)
def merged_select(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    local = [index.build_pattern(codes.where(F.col("id") % 2 == k), 16) for k in (0, 1)]
    return search.select_batch(index.merge_indexes(local), asked(codes), H)


# --- maintenance


def _changed(name: str, steps: Callable[[maintenance.MaintainedIndex, DataFrame], maintenance.MaintainedIndex], sql_rows: str) -> None:
    @registered(f"{name}_then_select", f"WITH {_v()}, {_ASKED}, changed AS ({sql_rows}) SELECT a.query_id, c.id, {_NEAR} AS dist FROM asked a, changed c WHERE {_NEAR} <= {H}")
    def query(spark, sf_dir):
        codes = v_codes(spark, sf_dir)
        return steps(maintenance.MaintainedIndex.build(codes, 16), codes).select(asked(codes), H)


_NEW = "SELECT id + 1000000 AS id, xor(code, 1) AS code FROM codes WHERE id % 7 = 0"


def _new(codes: DataFrame) -> DataFrame:
    return codes.where("id % 7 = 0").select((F.col("id") + 1000000).alias("id"), F.col("code").bitwiseXOR(C.lit(1)).alias("code"))


_changed("delete", lambda m, c: m.delete(c.where("id % 7 = 0").select("id")), "SELECT id, code FROM codes WHERE id % 7 <> 0")
_changed("insert", lambda m, c: m.insert(_new(c)), f"SELECT id, code FROM codes UNION ALL {_NEW}")
_changed("update", lambda m, c: m.update(c.where("id % 7 = 0").select("id", F.col("code").bitwiseXOR(C.lit(3)).alias("code"))), "SELECT id, CASE WHEN id % 7 = 0 THEN xor(code, 3) ELSE code END AS code FROM codes")
_changed("flush", lambda m, c: m.insert(_new(c)).flush(), f"SELECT id, code FROM codes UNION ALL {_NEW}")
_changed("compact", lambda m, c: m.delete(c.where("id % 7 = 0").select("id")).insert(_new(c)).compact(), f"SELECT id, code FROM codes WHERE id % 7 <> 0 UNION ALL {_NEW}")

@registered("codes_after_delete", f"WITH {_v()}, {_ASKED} SELECT DISTINCT a.query_id, c.code, {_NEAR} AS dist FROM asked a, (SELECT * FROM codes WHERE id % 7 <> 0) c WHERE {_NEAR} <= {H}")
def codes_after_delete(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    kept = maintenance.MaintainedIndex.build(codes, 16).delete(codes.where("id % 7 = 0").select("id")).flush()
    return search.select_codes(kept.index, asked(codes), H)


_CHANGED_WINDOWS = f"WITH {_v()}, {{windows}} SELECT 65535 & xor(65535, pmask) AS mask, code & xor(65535, pmask) AS value, count(*) AS freq FROM placed JOIN patterns USING (win) WHERE code IN (SELECT code FROM codes WHERE id % 7 <> 0) GROUP BY 1, 2"


@registered("delete_nodes", _CHANGED_WINDOWS.format(windows=_WINDOWS))
def delete_nodes(spark, sf_dir):
    """Bottom nodes and their counts after a delete by walks."""
    codes = v_codes(spark, sf_dir)
    shrunk = maintenance.without_rows(index.build_index(codes, 16, max_depth=2), codes.where("id % 7 = 0").select("id"))
    return shrunk.nodes.where("level = 0").select("mask", "value", "freq")


@registered("insert_nodes", f"""WITH {_v()} SELECT DISTINCT code FROM (SELECT id, code FROM codes UNION ALL {_NEW})""")
def insert_nodes(spark, sf_dir):
    """Codes that the index has after inserts by walks, with those that found no place."""
    codes = v_codes(spark, sf_dir)
    grown, rest = index.with_rows(index.build_index(codes, 16, max_depth=2), _new(codes))
    return grown.walks.select("code").union(rest.select("code")).distinct()


# --- partitions

_SAMPLE = "sampled AS (SELECT id, code FROM codes ORDER BY md5('s:' || id), id LIMIT 100)"
_PIVOTS = f"""ranked AS (SELECT {_gray_rank_sql('code', 16)} AS r, row_number() OVER (ORDER BY {_gray_rank_sql('code', 16)}) - 1 AS nth FROM sampled),
pivots AS (SELECT DISTINCT r FROM ranked WHERE nth IN (25, 50, 75))"""
_PARTS = f"parts AS (SELECT c.id, c.code, (SELECT count(*) FROM pivots p WHERE p.r <= {_gray_rank_sql('c.code', 16)})::INTEGER AS part_id FROM codes c)"


@registered("sample_rows", f"WITH {_v()}, {_SAMPLE} SELECT id, code FROM sampled")
def sample_rows(spark, sf_dir):
    return partition.sample_rows(v_codes(spark, sf_dir), "id", 100)


@registered("assign_partition", f"WITH {_v()}, {_SAMPLE}, {_PIVOTS}, {_PARTS} SELECT id, code, part_id FROM parts")
def assign_partition(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    return partition.assign_partition(codes, partition.gray_pivots(partition.sample_rows(codes, "id", 100), 4))


@registered("partition_skew", f"WITH {_v()}, {_SAMPLE}, {_PIVOTS}, {_PARTS}, sizes AS (SELECT part_id, count(*) AS n FROM parts GROUP BY part_id) SELECT count(*) AS parts, max(n) AS largest, round(avg(n), 6) AS mean, round(max(n) / avg(n), 6) AS skew FROM sizes")
def partition_skew(spark, sf_dir):
    return partition.partition_skew(assign_partition(spark, sf_dir))


@registered("sampling_sweep")
def sampling_sweep(spark, sf_dir):
    """Balance of Gray ranges and recall of the approximate join's codes, by the size of the sample they are learned on."""
    df = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    v = vectors(spark, sf_dir)
    some = every_fiftieth(v)
    exact = knn.scan_knn(v, some, K_SELECT, send=None)
    out = None
    for size in (25, 100, 400):
        model = encoders.fit_spectral(partition.sample_rows(df, "vec_id", size, "fit"), "embedding", 32)
        coded = model.encode(df, "embedding").select(F.col("vec_id").alias("id"), "code", encoders.quantised("embedding").alias("q"))
        skew = partition.partition_skew(partition.assign_partition(coded, partition.gray_pivots(partition.sample_rows(coded, "id", size), 8)))
        found = knn.hamming_knn(coded, every_fiftieth(coded.where("q is not null")), K_SELECT, 32, send=None)
        row = skew.crossJoin(knn.precision_recall(found, exact)).select(F.lit(size).alias("sample"), "parts", "skew", "precision", "recall")
        out = row if out is None else out.unionByName(row)
    return out


# --- nearest neighbours

_D2 = "CAST(list_sum(list_transform(range(1, 65), lambda i: (a.q[i] - v.q[i]) * (a.q[i] - v.q[i]))) AS BIGINT)"


def _knn_sql(queries: str, k: int) -> str:
    return f"""WITH {_QUANT}, a AS ({queries}), d AS (
    SELECT a.id AS query_id, v.id, {_D2} AS d2 FROM a, quant v WHERE a.id <> v.id
), ranked AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY d2, id) AS INTEGER) AS rank FROM d)
SELECT query_id, id, d2, rank FROM ranked WHERE rank <= {k}"""


@registered("knn_scan", _knn_sql("SELECT * FROM quant WHERE id % 50 = 0", K_SELECT))
def knn_scan(spark, sf_dir):
    v = vectors(spark, sf_dir)
    return knn.scan_knn(v, every_fiftieth(v), K_SELECT, send=None)


def _radius_sql(bits: int, k: int = K_SELECT, h0: int = 3) -> str:
    """k nearest among the rows within the least radius of the ladder that holds more than k."""
    ladder = ", ".join(str(x) for x in [*[x for x in knn.RADII if h0 <= x < bits], bits])
    return f"""WITH {_v(bits)}, c AS (SELECT codes.id, code, q FROM codes JOIN quant USING (id)), near AS (
    SELECT a.id AS query_id, v.id, {_DIST.format(a='a.code', b='v.code')} AS dist, {_D2} AS d2 FROM (SELECT * FROM c WHERE id % 50 = 0) a, c v
), counts AS (SELECT query_id, h, count(*) FILTER (WHERE dist <= h) AS n FROM near, (SELECT unnest([{ladder}]) AS h) GROUP BY query_id, h
), radius AS (SELECT query_id, coalesce(min(h) FILTER (WHERE n > {k}), {bits}) AS h FROM counts GROUP BY query_id
), ranked AS (
    SELECT query_id, id, d2, CAST(row_number() OVER (PARTITION BY query_id ORDER BY d2, id) AS INTEGER) AS rank FROM near JOIN radius USING (query_id) WHERE dist <= h AND id <> query_id
) SELECT query_id, id, d2, rank FROM ranked WHERE rank <= {k}"""


def _index_knn(bits: int, build: Callable[[DataFrame], packed.Walks]) -> Query:
    def query(spark, sf_dir):
        rows, tasks = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"]), spark.sparkContext.defaultParallelism
        rows = rows if rows.rdd.getNumPartitions() >= tasks else rows.repartition(2 * tasks, "vec_id")  # a small file is one task
        coded = staged(knn.with_codes(rows, "vec_id", "embedding", bits, 64), "coded")
        return knn.index_knn(build(coded.select("id", "code")), coded, every_fiftieth(coded), K_SELECT)

    return query


for _bits in (32, 64):
    registered(f"knn_pattern_{_bits}", _radius_sql(_bits))(_index_knn(_bits, lambda c, n=_bits: packed.pattern_walks(c, n)))
    registered(f"knn_segment_{_bits}", _radius_sql(_bits))(_index_knn(_bits, lambda c, n=_bits: packed.segment_walks(c, n, 8)))


@registered("knn_hamming", _radius_sql(32))
def knn_hamming(spark, sf_dir):
    coded = knn.with_codes(load(spark, sf_dir, "embeddings", ["vec_id", "embedding"]), "vec_id", "embedding", 32, 64)
    return knn.hamming_knn(coded, every_fiftieth(coded), K_SELECT, 32, send=None)


@registered("knn_lsh")
def knn_lsh(spark, sf_dir):
    v = vectors(spark, sf_dir)
    return knn.lsh_knn(v, every_fiftieth(v), K_SELECT, 64)


@registered("knn_zforest")
def knn_zforest(spark, sf_dir):
    v = vectors(spark, sf_dir)
    return knn.zforest_knn(v, every_fiftieth(v), K_SELECT, 64)


@registered("knn_join_pivot", _knn_sql("SELECT * FROM quant", K))
def knn_join_pivot(spark, sf_dir):
    v = vectors(spark, sf_dir)
    return knn.pivot_knn_join(v, v, partition.sample_rows(v, "id", 32, "p"), K)


@registered("knn_join_zcurve")
def knn_join_zcurve(spark, sf_dir):
    v = vectors(spark, sf_dir)
    return knn.zcurve_knn_join(v, v, K, 64)


@registered("knn_join_hamming", f"""WITH {_v()}, d AS (
    SELECT r.id AS query_id, s.id, CAST({_PAIR} AS BIGINT) AS d2 FROM codes r, codes s WHERE r.id <> s.id AND {_PAIR} <= {H}
), ranked AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY d2, id) AS INTEGER) AS rank FROM d)
SELECT query_id, id, d2, rank FROM ranked WHERE rank <= {K}""")
def knn_join_hamming(spark, sf_dir):
    coded = v_codes(spark, sf_dir)
    return knn.hamming_knn_join(coded, coded, K, 16, H)


@registered("precision_recall", f"""WITH found AS ({_radius_sql(32)}), wanted AS ({_knn_sql('SELECT * FROM quant WHERE id % 50 = 0', K_SELECT)}),
n AS (SELECT (SELECT count(*) FROM found) AS found, (SELECT count(*) FROM wanted) AS wanted, (SELECT count(*) FROM found JOIN wanted USING (query_id, id)) AS common)
SELECT found, wanted, common, round(common / found, 6) AS precision, round(common / wanted, 6) AS recall FROM n""")
def precision_recall(spark, sf_dir):
    v = vectors(spark, sf_dir)
    return knn.precision_recall(knn_hamming(spark, sf_dir), knn.scan_knn(v, every_fiftieth(v), K_SELECT, send=None))


# --- scale-up, measures, sweeps


def _scale_sql(order: str) -> str:
    per = " UNION ALL ".join(f"SELECT p_partkey AS id, '{c}' AS dim, CAST({c} AS DOUBLE) AS value FROM part" for c in ("p_size", "p_retailprice"))
    return f"""WITH long AS ({per}), ranked AS (
    SELECT dim, value, row_number() OVER (PARTITION BY dim ORDER BY {order}) AS place, count(*) OVER (PARTITION BY dim) AS last
    FROM (SELECT dim, value, count(*) AS n FROM long GROUP BY dim, value)
), shifted AS (
    SELECT l.id, l.dim, k.copy, t.value FROM long l JOIN ranked r ON l.dim = r.dim AND l.value = r.value
    CROSS JOIN (SELECT unnest(range(3)) AS copy) k JOIN ranked t ON t.dim = r.dim AND t.place = least(r.place + k.copy, r.last)
) SELECT id + copy * (SELECT max(p_partkey) + 1 FROM part) AS id, copy::INTEGER AS copy, max(value) FILTER (WHERE dim = 'p_size') AS p_size,
    max(value) FILTER (WHERE dim = 'p_retailprice') AS p_retailprice FROM shifted GROUP BY shifted.id, copy"""


@registered("scale_up_value", _scale_sql("value"))
def scale_up_value(spark, sf_dir):
    return scaleup.scale_up(load(spark, sf_dir, "part"), "p_partkey", ["p_size", "p_retailprice"], 3)


@registered("scale_up_frequency", _scale_sql("n, value"))
def scale_up_frequency(spark, sf_dir):
    return scaleup.scale_up(load(spark, sf_dir, "part"), "p_partkey", ["p_size", "p_retailprice"], 3, "frequency")


@registered("index_stats")
def index_stats(spark, sf_dir):
    return metrics.index_stats(index.build_pattern(v_codes(spark, sf_dir), 16))


@registered("index_bytes")
def index_bytes(spark, sf_dir):
    return metrics.index_bytes(index.build_pattern(v_codes(spark, sf_dir), 16))


@registered("shuffle_model")
def shuffle_model(spark, sf_dir):
    """Modelled bytes moved by each join of V with itself on 16 parts, at growing scale."""
    codes = v_codes(spark, sf_dir)
    n = codes.count()
    size = int(metrics.index_bytes(index.build_pattern(codes, 16)).first()["leafless"])
    rows = [(s, name, moved) for s in (1, 5, 10, 15, 20, 25) for name, moved in metrics.shuffle_model(n * s, n * s, 64, 16, size * s).items()]
    return spark.createDataFrame(rows, "scale int, method string, bytes long")


@registered("threshold_sweep", f"WITH {_v()}, {_ASKED}, d AS (SELECT {_NEAR} AS dist FROM asked a, codes c), hs AS (SELECT unnest([0, 1, 2, 3, 4, 5, 6, 8])::INTEGER AS h) SELECT h, count(*) AS answers FROM hs JOIN d ON dist <= h GROUP BY h")
def threshold_sweep(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    built, queries = index.build_pattern(codes, 16), asked(codes)
    found = [search.select_batch(built, queries, h).agg(F.lit(h).alias("h"), F.count(F.lit(1)).alias("answers")) for h in (0, 1, 2, 3, 4, 5, 6, 8)]
    out = found[0]
    for one in found[1:]:
        out = out.unionByName(one)
    return out


@registered("window_depth_sweep")
def window_depth_sweep(spark, sf_dir):
    """Nodes, edges and distances per query of the pattern index for window x depth."""
    codes = v_codes(spark, sf_dir)
    queries, out = asked(codes), None
    for window in (2, 8, 32):
        for depth in (1, 2):
            built = index.build_pattern(codes, 16, window=window, max_depth=depth)
            visits = search.search_stats(built, queries, H).agg(F.sum("distances").alias("distances"), F.sum("visited").alias("visited"))
            row = metrics.index_stats(built).crossJoin(visits).select(F.lit(window).alias("window"), F.lit(depth).alias("depth"), "nodes", "edges", "distances", "visited")
            out = row if out is None else out.unionByName(row)
    return out


@registered("report_cube", f"WITH {_v()}, p AS (SELECT {_PAIR} AS dist, r.id % 2 AS side FROM codes r, codes s WHERE {_PAIR} <= {H}) SELECT dist, side, count(*) AS n FROM p GROUP BY CUBE (dist, side)")
def report_cube(spark, sf_dir):
    codes = v_codes(spark, sf_dir)
    pairs = baselines.block_join(codes, codes, 16, H).withColumn("side", F.col("r_id") % 2)
    return pairs.cube("dist", "side").agg(F.count(F.lit(1)).alias("n"))


# --- uses


@registered("dup_documents", f"WITH {_D} SELECT r.id AS r_id, s.id AS s_id, {_PAIR} AS dist FROM codes r, codes s WHERE r.id < s.id AND {_PAIR} <= {H}")
def dup_documents(spark, sf_dir):
    codes = staged(d_codes(spark, sf_dir), "codes")  # texts are read once
    return join.hamming_join(codes, codes, 60, H, "pattern", pairs="unordered")


def _text_codes_sql(rows: str, bits: int) -> str:
    """Codes of texts ``(id, text)``: majority of the leading bits of the words' hashes."""
    return f"""texts AS ({rows}), words AS (SELECT id, unnest(list_filter(string_split_regex(lower(text), '[^a-z0-9]+'), lambda x: x <> '')) AS word FROM texts
), hashed AS (SELECT id, ('0x' || substr(md5(word), 1, 15))::BIGINT AS h FROM words
), codes AS (SELECT id, sum(CASE WHEN 2 * votes > n THEN 1::BIGINT << ({bits - 1} - b)::INTEGER ELSE 0 END)::BIGINT AS code FROM (
        SELECT id, b, count(*) AS n, sum((h >> (59 - b)::INTEGER) & 1) AS votes FROM hashed, range({bits}) t(b) GROUP BY id, b) GROUP BY id)"""


_PLAIN_PAGES = "SELECT page_id AS id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS text FROM pages"


@registered("dup_pages", f"WITH {_text_codes_sql(_PLAIN_PAGES, 32)} SELECT r.id AS r_id, s.id AS s_id, {_PAIR} AS dist FROM codes r, codes s WHERE r.id < s.id AND {_PAIR} <= {H}")
def dup_pages(spark, sf_dir):
    """Near-equal pages: tags taken out, 32-bit text codes within 3 bits."""
    pages = load(spark, sf_dir, "pages", ["page_id", "html"]).withColumn("plain", F.regexp_replace("html", "<[^>]*>", " "))
    codes = encoders.encode_text(pages, "plain", 32).select(F.col("page_id").alias("id"), "code")
    return join.hamming_join(codes, codes, 32, H, "pattern", pairs="unordered")


def _units_sql(table: str, key: str) -> str:
    """Sentences and lines of at least six words, numbered, as ids of their own."""
    cut = f"SELECT {key} AS owner, string_split_regex(text, '[.!?]\\s+|\\n') AS parts FROM {table} WHERE text IS NOT NULL"
    return f"""SELECT owner, [owner, nth] AS id, part AS text FROM (SELECT owner, unnest(parts) AS part, generate_subscripts(parts, 1) AS nth FROM ({cut}))
    WHERE len(list_filter(string_split_regex(trim(part), '\\s+'), lambda w: w <> '')) >= 6"""


def _unit_codes(df: DataFrame, key: str) -> DataFrame:
    """``owner, id, code`` of the units; equal units share a code and an id, which is the code."""
    units = encoders.split_units(df, key, "text")
    return encoders.encode_text(units, "text", 60).where("code is not null").select(F.col("id").alias("owner"), F.col("code").alias("id"), "code").distinct()


_LEAK = f"""WITH item_units AS ({_units_sql('benchmark', 'item_id')}), doc_units AS ({_units_sql('documents', 'doc_id')}),
r AS (WITH {_text_codes_sql('SELECT id, text FROM item_units', 60)} SELECT DISTINCT id[1] AS item_id, code FROM codes),
s AS (WITH {_text_codes_sql('SELECT id, text FROM doc_units', 60)} SELECT DISTINCT id[1] AS doc_id, code FROM codes)
SELECT item_id, doc_id, min({_PAIR}) AS dist FROM r, s WHERE {_PAIR} <= 8 GROUP BY item_id, doc_id"""


@registered("benchmark_leak", _LEAK)
def benchmark_leak(spark, sf_dir):
    """Sentences of the benchmark that documents hold nearly word by word."""
    r = _unit_codes(load(spark, sf_dir, "benchmark", ["item_id", "text"]), "item_id")
    s = _unit_codes(load(spark, sf_dir, "documents", ["doc_id", "text"]), "doc_id")
    near = baselines.block_join(r.select("id", "code").distinct(), s.select("id", "code").distinct(), 60, 8, blocks=10)
    items, docs = r.select(F.col("owner").alias("item_id"), F.col("id").alias("r_id")), s.select(F.col("owner").alias("doc_id"), F.col("id").alias("s_id"))
    return near.join(items, "r_id").join(docs, "s_id").groupBy("item_id", "doc_id").agg(F.min("dist").alias("dist"))


@registered("label_agreement", f"""WITH {_v()}, p AS (SELECT r.id AS a, s.id AS b, {_PAIR} AS dist FROM codes r, codes s WHERE r.id < s.id AND {_PAIR} <= {H})
SELECT dist, count(*) AS pairs, round(avg(CASE WHEN x.label = y.label THEN 1.0 ELSE 0.0 END), 6) AS agreement FROM p JOIN embeddings x ON x.vec_id = a JOIN embeddings y ON y.vec_id = b GROUP BY dist""")
def label_agreement(spark, sf_dir):
    """Share of Hamming neighbours with the query's label, by distance."""
    labels = load(spark, sf_dir, "embeddings", ["vec_id", "label"])
    codes = v_codes(spark, sf_dir)
    pairs = join.hamming_join(codes, codes, 16, H, "block10", pairs="unordered")
    a, b = labels.toDF("r_id", "r_label"), labels.toDF("s_id", "s_label")
    return pairs.join(a, "r_id").join(b, "s_id").groupBy("dist").agg(F.count(F.lit(1)).alias("pairs"), F.round(F.avg((F.col("r_label") == F.col("s_label")).cast("double")), 6).alias("agreement"))


@registered("events_window_counts", "SELECT date_trunc('hour', ts) AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def events_window_counts(spark, sf_dir):
    coded = streams.coded_events(load(spark, sf_dir, "events")).where("code is not null")
    return streams.window_counts(coded).withColumn("window_start", F.col("window_start").cast("timestamp_ntz"))


@registered("events_near_in_time")
def events_near_in_time(spark, sf_dir):
    coded = staged(streams.coded_events(load(spark, sf_dir, "events"), encode=encoders.encode_features_batched).select("event_id", "at", "code"), "events")
    return streams.near_in_time(coded, coded, 32, 2, 600)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Leafless pattern join of the vectors' 16-bit codes with themselves."""
    codes = v_codes(spark, sf_dir)
    return join.pattern_join(codes, codes, 16, H, mode="leafless")
