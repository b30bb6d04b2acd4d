"""Nearest neighbours: exact scans and pivot join, Hamming candidates, Euclidean hashing, Z-order forest.

Vectors are ``(id, vec array<double>)``; distances are squared and on integers (components times 2^20, rounded), so ties
and sums are the same everywhere.  Answers are ``query_id, id, d2, rank``, ties by id.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bitnear.functions.codes import hamming
from bitnear.operators.baselines import attach, block_join
from bitnear.operators.encoders import _dot, _md5_number, encode_quantised, projection_weights, quantised
from bitnear.operators.index import SEND_BYTES, CodeIndex
from bitnear.operators.join import pattern_join
from bitnear.operators.packed import Walks, code_counts, select_packed, walks_of
from bitnear.operators.search import select_codes
from bitnear.sources.staging import staged


def quantised_vectors(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    return df.where(F.col(vec_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), quantised(vec_col).alias("q"))


def squared(a: Column | str, b: Column | str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("long"), lambda s, x: s + x)


def _ranked(pairs: DataFrame, k: int, order: list[Column | str] | None = None) -> DataFrame:
    """The k nearest per query; Spark keeps k rows a task and query before it shuffles."""
    w = Window.partitionBy("query_id").orderBy(*(order or ["d2", "id"]))
    return pairs.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "id", "d2", "rank")


def scan_knn(vectors: DataFrame, queries: DataFrame, k: int, skip_self: bool = True, send: str | None = "queries") -> DataFrame:
    """Exact k nearest by comparing every query with every row; ``send`` as in :func:`search.seed`, None for queries that grow."""
    asked = queries.select(F.col("id").alias("query_id"), F.col("q").alias("qq"))
    pairs = vectors.join(F.broadcast(asked) if send == "queries" else asked, F.col("id") != F.col("query_id") if skip_self else F.lit(True))
    return _ranked(pairs.select("query_id", "id", squared("q", "qq").alias("d2")), k)


# --- Hamming candidates

RADII = (3, 5, 8, 12, 16, 24, 32, 48, 64)
#: Codes and queries by whose distances a search chooses its first radius; pairs whose vectors are compared at once.
SAMPLED, PAIRS_AT_ONCE = (4096, 64), 1 << 13
#: Measured pairs after which a task keeps only the nearest.
PAIRS_HELD = 1 << 20
#: Rows of a share whose vectors one task holds about, and of a code above which its rows go to several shares.
SHARE_ROWS, HOT_ROWS = 50_000, 5_000


def with_codes(df: DataFrame, id_col: str, vec_col: str, bits: int, dims: int, seed: int = 1) -> DataFrame:
    """``id, code, q`` of the vectors that are not null: both by one pass in arrays."""
    return encode_quantised(df.where(F.col(vec_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("vec")), bits, dims, seed)


def enough_radius(codes: DataFrame, queries: DataFrame, k: int, bits: int, h0: int = 3, send: str | None = "queries") -> DataFrame:
    """``query_id, h``: the least radius of the ladder within which a query finds k rows.

    One histogram of distances between distinct codes and queries; a stated set of queries is sent.
    """
    ladder = [x for x in RADII if h0 <= x < bits] + [bits]
    heavy = codes.groupBy("code").agg(F.count(F.lit(1)).alias("n"))
    asked = queries.select(F.col("id").alias("query_id"), F.col("code").alias("qc"))
    near = heavy.join(F.broadcast(asked) if send == "queries" else asked, hamming("code", "qc") <= bits)
    counts = near.groupBy("query_id").agg(*[F.sum(F.when(hamming("code", "qc") <= h, F.col("n")).otherwise(0)).alias(f"h{h}") for h in ladder])
    return counts.select("query_id", F.coalesce(*[F.when(F.col(f"h{h}") > k, F.lit(h)) for h in ladder], F.lit(bits)).alias("h"))


def hamming_knn(coded: DataFrame, queries: DataFrame, k: int, bits: int, h0: int = 3, exact_rerank: bool = True, send: str | None = "queries") -> DataFrame:
    """Approximate k nearest: rows within the least sufficient Hamming radius, reranked by true distance.

    ``exact_rerank=False`` ranks by Hamming distance alone.
    """
    radius = enough_radius(coded, queries, k, bits, h0, send)
    asked = queries.join(radius, F.col("id") == F.col("query_id")).select("query_id", F.col("code").alias("qc"), F.col("q").alias("qq"), "h")
    near = coded.join(F.broadcast(asked) if send == "queries" else asked, (hamming("code", "qc") <= F.col("h")) & (F.col("id") != F.col("query_id")))
    score = squared("q", "qq") if exact_rerank else hamming("code", "qc").cast("long")
    return _ranked(near.select("query_id", "id", score.alias("d2")), k)


def first_radius(heavy: DataFrame, queries: DataFrame, k: int, ladder: list[int], total: int) -> int:
    """The rung at which half of some queries find more than k rows, by a sample of the ``total`` codes ``(code, n)``.

    Only where a search begins depends on it, not what is found.
    """
    some = [(r["code"], r["n"]) for r in heavy.orderBy(F.xxhash64("code")).limit(SAMPLED[0]).collect()]
    asked = [r["code"] for r in queries.orderBy(F.xxhash64("query_id", "code")).limit(SAMPLED[1]).select("code").collect()]
    if not some or not asked:
        return ladder[0]
    codes, n = np.array([c for c, _ in some], np.int64), np.array([n for _, n in some], float)
    near = np.bitwise_count((codes[None, :] ^ np.array(asked, np.int64)[:, None]).view(np.uint64))
    share = total / len(some)
    for h in ladder:
        if np.median(((near <= h) * n).sum(axis=1)) * share > k:
            return h
    return ladder[-1]


def index_knn(index: CodeIndex | Walks, coded: DataFrame, queries: DataFrame, k: int, h0: int = 3, exact_rerank: bool = True) -> DataFrame:
    """Approximate k nearest by searches of an index, or of its walks, on the codes of ``coded``, with a growing radius.

    Queries that have found more than k rows stop; the others search again with the next radius.  A search begins at the
    rung where about half the queries will stop; of what it found, a query keeps the least rung that holds more than k.
    Kept rows are reranked by true distance, or by Hamming distance alone.  Rows are attached to codes at the end only.
    """
    walks = index if isinstance(index, Walks) else walks_of(index)
    heavy = walks.counts if walks and walks.counts is not None else code_counts(coded)
    left = staged(queries.where("code is not null").select(F.col("id").alias("query_id"), "code"), "knn-queries")
    asked = queries.select(F.col("id").alias("query_id"), F.col("q").alias("qq"))
    size = asked.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("query_id").alias("ids"), F.max(F.size("qq")).alias("dims")).first()
    sizes = heavy.agg(F.count(F.lit(1)).alias("codes"), F.sum("n").alias("rows"), F.count_if(F.col("n") > HOT_ROWS).alias("hot")).first()
    if walks:
        walks = replace(walks, once=size["n"] == size["ids"], rows=walks.rows if walks.counts is not None else walks.rows.join(heavy, "code"))
    ladder, found = [x for x in RADII if h0 <= x < index.bits] + [index.bits], None
    for h in ladder[ladder.index(first_radius(heavy, left, k, ladder, sizes["codes"])) :]:
        near = select_packed(walks, left, h) if walks else select_codes(index, left, h).join(heavy, "code")
        near = staged(near.select("query_id", F.col("code").alias("near_code"), "dist", "n"), "knn-near")
        rungs = [x for x in ladder if x <= h]
        sums = [F.sum(F.when(F.col("dist") <= x, F.col("n")).otherwise(0)).alias(f"h{x}") for x in rungs]
        least = F.coalesce(*[F.when(F.col(f"h{x}") > k, F.lit(x)) for x in rungs], *([F.lit(h)] if h == index.bits else []))
        enough = staged(near.groupBy("query_id").agg(*sums).select("query_id", least.alias("h")).where("h is not null"), "knn-enough")
        near = near.join(enough, "query_id").where("dist <= h").select("query_id", "near_code", "dist")
        found = near if found is None else found.unionByName(near)
        if h == index.bits:
            break
        left = left.join(enough, "query_id", "left_anti")
        if left.isEmpty():
            break
        left = staged(left, "knn-queries")
    small = size["n"] * (16 + 8 * (size["dims"] or 0)) <= SEND_BYTES
    if exact_rerank and small and size["n"]:
        return _ranked(_nearest_rows(found, coded, heavy, sizes, asked, k), k)
    rows = found.join(coded.select("id", F.col("code").alias("near_code"), "q"), "near_code").where("id != query_id")
    asked = F.broadcast(asked) if small else asked  # else each pair's vector moves twice
    score = squared("q", "qq") if exact_rerank else F.col("dist").cast("long")
    return _ranked(rows.join(asked, "query_id").select("query_id", "id", score.alias("d2")), k)


def _nearest_rows(found: DataFrame, coded: DataFrame, heavy: DataFrame, sizes: Row, asked: DataFrame, k: int) -> DataFrame:
    """``query_id, id, d2`` of the rows of found codes: in each share of rows the k nearest of a query.

    Rows of a code lie in one share, or in several where the code has very many (``sizes``: how many such ``hot`` codes).
    """
    spark = coded.sparkSession
    sent = asked.toArrow()
    queries = spark.sparkContext.broadcast((sent.column("query_id").to_numpy(), *_filled(sent.column("qq").combine_chunks())))
    n = max(2 * spark.sparkContext.defaultParallelism, -(-(sizes["rows"] or 0) // SHARE_ROWS))
    pairs = found.select("query_id", "near_code")
    rows = coded.where("code is not null").select("id", F.col("code").alias("near_code"), "q")
    if sizes["hot"]:
        hot = heavy.where(F.col("n") > HOT_ROWS).select(F.col("code").alias("near_code"), F.ceil(F.col("n") / HOT_ROWS).cast("int").alias("cuts"))
        hot = F.broadcast(hot) if sizes["hot"] * 16 <= SEND_BYTES else hot
        cuts = F.coalesce("cuts", F.lit(1))
        pairs = pairs.join(hot, "near_code", "left").withColumn("cut", F.explode(F.sequence(F.lit(0), cuts - 1)))
        rows = rows.join(hot, "near_code", "left").withColumn("cut", F.pmod(F.xxhash64("id"), cuts).cast("int"))
    else:
        pairs, rows = pairs.withColumn("cut", F.lit(0)), rows.withColumn("cut", F.lit(0))
    share = F.pmod(F.xxhash64("near_code", "cut"), F.lit(n)).cast("int")
    pairs = pairs.select("query_id", "near_code", "cut", share.alias("share")).repartition(n, "share")
    rows = rows.select("id", "near_code", "q", "cut", share.alias("share")).repartition(n, "share")
    return pairs.groupBy("share").cogroup(rows.groupBy("share")).applyInArrow(_measured(queries, k), "query_id long, id long, d2 long")


def _filled(lists: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Vectors as a matrix, and which of its places hold a component."""
    cuts = lists.offsets.to_numpy()
    sizes = np.diff(cuts)
    there = np.arange(sizes.max(initial=0))[None, :] < sizes[:, None]
    flat = lists.values.slice(cuts[0], cuts[-1] - cuts[0])
    if not flat.null_count and there.all():
        return flat.to_numpy().reshape(there.shape), there
    values, known = np.zeros(there.shape, np.int64), there.copy()
    values[there] = flat.fill_null(0).to_numpy()
    known[there] = flat.is_valid().to_numpy(zero_copy_only=False)
    return values, known


def _matched(keys: np.ndarray, table: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of all equal pairs of ``keys`` and ``table``, whose order is given."""
    rising = table[order]
    lo, hi = np.searchsorted(rising, keys, "left"), np.searchsorted(rising, keys, "right")
    n = hi - lo
    return np.repeat(np.arange(len(keys)), n), order[np.arange(n.sum()) + np.repeat(lo - (np.cumsum(n) - n), n)]


def _squared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sums of squared differences; in numbers of any size where 64 bits could overflow, which then is an error."""
    if max(map(abs, (int(a.min(initial=0)), int(a.max(initial=0)), int(b.min(initial=0)), int(b.max(initial=0))))) * 2 >= int((2**62 // max(1, a.shape[1])) ** 0.5):
        return ((a.astype(object) - b.astype(object)) ** 2).sum(axis=1).astype(np.int64)
    diff = a - b
    return np.einsum("ij,ij->i", diff, diff)


def _measured(queries, k: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        best, held = [(np.zeros(0, np.int64),) * 3], 0
        if left.num_rows and right.num_rows:
            ids, vectors, known = queries.value
            q, there = _filled(right.column("q").combine_chunks())
            dims = min(q.shape[1], vectors.shape[1])  # what only one side has does not count
            q, there, vectors, known = q[:, :dims], there[:, :dims], vectors[:, :dims], known[:, :dims]
            whole = there.all() and known.all()
            row_ids = right.column("id").to_numpy()
            keys = [np.unique(np.concatenate([t.column(c).to_numpy() for t in (left, right)]), return_inverse=True)[1] for c in ("near_code", "cut")]
            places = keys[0] * (keys[1].max() + 1) + keys[1]  # a code's rows of one cut
            codes, row_codes, asked = places[: left.num_rows], places[left.num_rows :], left.column("query_id").to_numpy()
            order, id_order = np.argsort(row_codes, kind="stable"), np.argsort(ids, kind="stable")
            step = max(1, (1 << 16) // int(np.unique(row_codes, return_counts=True)[1].max()))
            for lo in range(0, len(asked), step):
                pair, row = _matched(codes[lo : lo + step], row_codes, order)
                of, query = _matched(asked[lo : lo + step][pair], ids, id_order)
                row = row[of]
                other = row_ids[row] != ids[query]
                row, query = row[other], query[other]
                for a in range(0, len(row), PAIRS_AT_ONCE):
                    r, w = row[a : a + PAIRS_AT_ONCE], query[a : a + PAIRS_AT_ONCE]
                    x, y = q[r], vectors[w]
                    if not whole:
                        both = there[r] & known[w]
                        x, y = np.where(both, x, 0), np.where(both, y, 0)
                    best.append((ids[w], row_ids[r], _squared(x, y)))
                    held += len(r)
                if held > PAIRS_HELD:
                    best, held = [_best(*map(np.concatenate, zip(*best)), k)], 0
        who, at, d2 = _best(*map(np.concatenate, zip(*best)), k)
        return pa.table({"query_id": who, "id": at, "d2": d2})

    return run


def _best(who: np.ndarray, at: np.ndarray, d2: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k least of each query by distance and id."""
    order = np.lexsort([at, d2, who])
    who, at, d2 = who[order], at[order], d2[order]
    new = np.append(True, who[1:] != who[:-1])[: len(who)]
    first = np.maximum.accumulate(np.where(new, np.arange(len(who)), 0))
    kept = np.arange(len(who)) - first < k
    return who[kept], at[kept], d2[kept]


def hamming_knn_join(coded_r: DataFrame, coded_s: DataFrame, k: int, bits: int, h: int, method: str = "pattern", **options: object) -> DataFrame:
    """Approximate kNN join: Hamming join on codes, ranked by Hamming distance and id; shuffles codes, not vectors."""
    r, s = coded_r.select("id", "code"), coded_s.select("id", "code")
    pairs = pattern_join(s, r, bits, h, **options).select(F.col("s_id").alias("r_id"), F.col("r_id").alias("s_id"), "dist") if method == "pattern" else block_join(r, s, bits, h)
    return _ranked(pairs.where("r_id != s_id").select(F.col("r_id").alias("query_id"), F.col("s_id").alias("id"), F.col("dist").cast("long").alias("d2")), k)


# --- Euclidean hashing


def lsh_buckets(vectors: DataFrame, dims: int, tables: int, hashes: int, width: float, seed: int = 5) -> DataFrame:
    """``id, q, table_no, bucket``: floors of shifted integer projections, several joined to a bucket key."""
    step = int(width * (1 << 20) * 64)
    rows = vectors
    keys = []
    for t in range(tables):
        weights = projection_weights(dims, hashes, seed * 1000 + t)
        parts = [F.floor((_dot("q", w) + F.lit(_md5_number(f"shift:{seed}:{t}:{i}") % step).cast("long")) / F.lit(step)).cast("long") for i, w in enumerate(weights)]
        keys.append(F.struct(F.lit(t).alias("table_no"), F.xxhash64(*parts).alias("bucket")))
    return rows.select("id", "q", F.explode(F.array(*keys)).alias("t")).select("id", "q", "t.*")


def lsh_knn(vectors: DataFrame, queries: DataFrame, k: int, dims: int, tables: int = 20, hashes: int = 4, width: float = 1.0) -> DataFrame:
    """Candidates share a bucket in any table; reranked by true distance."""
    index = lsh_buckets(vectors, dims, tables, hashes, width)
    asked = lsh_buckets(queries, dims, tables, hashes, width).select(F.col("id").alias("query_id"), F.col("q").alias("qq"), "table_no", "bucket")
    met = index.join(asked, ["table_no", "bucket"]).where("id != query_id").select("query_id", "id", squared("q", "qq").alias("d2")).distinct()
    return _ranked(met, k)


def library_lsh_knn(vectors: DataFrame, query_vec: list[float], k: int, tables: int = 20, width: float = 1.0) -> DataFrame:
    """The same baseline by the library's random projection hashing; one query."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector
    from pyspark.ml.linalg import Vectors

    ready = vectors.select("id", array_to_vector(F.transform("q", lambda x: x / F.lit(float(1 << 20)))).alias("features"))
    model = BucketedRandomProjectionLSH(inputCol="features", outputCol="hashes", numHashTables=tables, bucketLength=width, seed=1).fit(ready)
    return model.approxNearestNeighbors(ready, Vectors.dense(query_vec), k).select("id", "distCol")


# --- Z-order forest


def z_values(vectors: DataFrame, dims: int, trees: int, axes: int = 8, bits: int = 4, seed: int = 9) -> DataFrame:
    """``id, q, tree, z``: per tree, ``axes`` integer projections cut to ``bits`` bits each and interleaved."""
    half = 64 * (1 << 20)
    keys = []
    for t in range(trees):
        cells = [F.greatest(F.lit(0), F.least(F.lit((1 << bits) - 1), F.floor((_dot("q", w) + F.lit(half)) / F.lit(2 * half / (1 << bits))).cast("int"))) for w in projection_weights(dims, axes, seed * 1000 + t)]
        z = F.lit(0).cast("long")
        for b in reversed(range(bits)):
            for cell in cells:
                z = F.shiftleft(z, 1).bitwiseOR(F.shiftright(cell, b).bitwiseAND(1).cast("long"))
        keys.append(F.struct(F.lit(t).alias("tree"), z.alias("z")))
    return vectors.select("id", "q", F.explode(F.array(*keys)).alias("t")).select("id", "q", "t.*")


def zforest_knn(vectors: DataFrame, queries: DataFrame, k: int, dims: int, trees: int = 25, axes: int = 8, bits: int = 4, levels: tuple[int, ...] = (2, 4, 6, 8, 12)) -> DataFrame:
    """Candidates share the longest z-prefix that still holds ``k`` rows, in any tree; reranked by true distance.

    Prefix lengths form a ladder (in bits); every row offers its prefixes, so the lookup is an equality join.
    """
    total = axes * bits

    def prefixes(df: DataFrame) -> DataFrame:
        offers = F.array(*[F.struct(F.lit(p).alias("len"), F.shiftrightunsigned("z", total - p).alias("prefix")) for p in levels])
        return df.select("id", "q", "tree", F.explode(offers).alias("o")).select("id", "q", "tree", "o.*")

    index = prefixes(z_values(vectors, dims, trees, axes, bits))
    asked = prefixes(z_values(queries, dims, trees, axes, bits)).select(F.col("id").alias("query_id"), F.col("q").alias("qq"), "tree", "len", "prefix")
    sizes = index.groupBy("tree", "len", "prefix").agg(F.count(F.lit(1)).alias("n"))
    longest = Window.partitionBy("query_id", "tree").orderBy(F.desc("enough"), F.when(F.col("enough") == 1, -F.col("len")).otherwise(F.col("len")))
    picked = asked.join(sizes, ["tree", "len", "prefix"]).withColumn("enough", (F.col("n") > k).cast("int")).withColumn("nth", F.row_number().over(longest)).where("nth = 1")
    met = index.drop("q").join(picked.select("query_id", "qq", "tree", "len", "prefix"), ["tree", "len", "prefix"]).where("id != query_id").select("query_id", "id").distinct()
    back = met.join(vectors, "id").join(queries.select(F.col("id").alias("query_id"), F.col("q").alias("qq")), "query_id")
    return _ranked(back.select("query_id", "id", squared("q", "qq").alias("d2")), k)


# --- exact pivot join


def pivot_knn_join(r: DataFrame, s: DataFrame, pivots: DataFrame, k: int, skip_self: bool = True) -> DataFrame:
    """Exact kNN join by Voronoi cells of pivots.

    Every row goes to its nearest pivot.  Per cell of R its radius, per cell of S its k + 1 least pivot distances, bound
    how far the k-th neighbour of any row of the R cell can be; a row of S is sent to the cells of R which the triangle
    inequality cannot exclude, and each cell is solved exactly.  Bounds are doubles with a slack; ranking is on integers.
    """
    slack, need = 1e-6, k + (1 if skip_self else 0)
    p = F.broadcast(pivots.select(F.col("id").alias("pivot"), F.col("q").alias("pq")))  # a bounded sample, by its caller

    def celled(df: DataFrame) -> DataFrame:
        near = df.join(p).select("id", "q", "pivot", F.sqrt(squared("q", "pq").cast("double")).alias("pd"))
        return staged(near.groupBy("id", "q").agg(F.min(F.struct("pd", "pivot")).alias("c")).select("id", "q", "c.pivot", "c.pd"), "cells")

    rc, sc = celled(r), celled(s)
    gaps = p.select(F.col("pivot").alias("r_cell"), F.col("pq").alias("a")).join(F.broadcast(pivots.select(F.col("id").alias("s_cell"), F.col("q").alias("b")))).select("r_cell", "s_cell", F.sqrt(squared("a", "b").cast("double")).alias("gap"))
    radius = rc.groupBy(F.col("pivot").alias("r_cell")).agg(F.max("pd").alias("radius"))
    least = Window.partitionBy("pivot").orderBy("pd")
    closest = sc.withColumn("nth", F.row_number().over(least)).where(F.col("nth") <= need).select(F.col("pivot").alias("s_cell"), "pd")
    reach = closest.join(gaps, "s_cell").join(radius, "r_cell").select("r_cell", (F.col("radius") + F.col("gap") + F.col("pd")).alias("reach"))
    nearest = Window.partitionBy("r_cell").orderBy("reach")
    theta = reach.withColumn("nth", F.row_number().over(nearest)).where(F.col("nth") == need).select("r_cell", F.col("reach").alias("theta"))
    bounds = radius.join(theta, "r_cell", "left").join(gaps, "r_cell").select("r_cell", "s_cell", "gap", "radius", F.coalesce("theta", F.lit(float("inf"))).alias("theta"))
    low, high = F.col("gap") - F.col("radius") - F.col("theta"), F.col("gap") + F.col("radius") + F.col("theta")
    sent = sc.select(F.col("id").alias("id"), "q", "pd", F.col("pivot").alias("s_cell")).join(F.broadcast(bounds), "s_cell").where((F.col("pd") >= low - slack * (1 + F.abs(low))) & (F.col("pd") <= high + slack * (1 + F.abs(high))))
    sizes = rc.groupBy(F.col("pivot").alias("r_cell")).agg(F.ceil(F.count(F.lit(1)) / CELL_ROWS).cast("int").alias("blocks"))
    asked = rc.select(F.col("id").alias("query_id"), F.col("q").alias("qq"), F.col("pivot").alias("r_cell")).join(sizes, "r_cell")
    asked = asked.withColumn("block", F.pmod(F.xxhash64("query_id"), F.col("blocks")).cast("int")).select("r_cell", "block", "query_id", "qq")
    met = sent.select("r_cell", "id", "q").withColumn("part", F.pmod(F.xxhash64("id"), F.lit(CELL_PARTS)).cast("int")).join(sizes, "r_cell").withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    spread = asked.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(CELL_PARTS - 1))))
    cell = ["r_cell", "block", "part"]
    pairs = spread.groupBy(*cell).cogroup(met.select("r_cell", "block", "part", "id", "q").groupBy(*cell)).applyInArrow(_nearest_in_cell(k, skip_self), "query_id long, id long, d2 long")
    return _ranked(pairs, k)


#: Queries of a cell that go to one task, and the shares into which the rows sent to a cell are dealt.
CELL_ROWS, CELL_PARTS = 2048, 4


def _nearest_in_cell(k: int, skip_self: bool):
    """The k nearest rows of a share of a cell for each query of a block, by exact matrix products."""

    def matrix(column: pa.ChunkedArray) -> np.ndarray:
        values = column.combine_chunks()
        return values.flatten().to_numpy(zero_copy_only=False).reshape(len(values), -1)

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[list[np.ndarray]] = [[], [], []]
        if left.num_rows and right.num_rows:
            a, b = matrix(left.column("qq")), matrix(right.column("q"))
            exact = float(np.abs(a).max()) * float(np.abs(b).max()) * a.shape[1] < 2.0**51  # doubles hold every sum
            a, b = (a.astype(np.float64), b.astype(np.float64)) if exact else (a, b)
            ids, rows = left.column("query_id").to_numpy(), right.column("id").to_numpy()
            order = np.argsort(rows, kind="stable")
            b, rows = b[order], rows[order]
            square = (b * b).sum(axis=1)
            for lo in range(0, len(a), 256):
                some = a[lo : lo + 256]
                d2 = ((some * some).sum(axis=1)[:, None] + square[None, :] - 2 * (some @ b.T)).astype(np.int64)
                if skip_self:
                    d2[ids[lo : lo + 256, None] == rows[None, :]] = np.iinfo(np.int64).max
                best = np.argsort(d2, axis=1, kind="stable")[:, :k]  # rows rise, so ties go to the smaller id
                near = np.take_along_axis(d2, best, 1)
                real = near < np.iinfo(np.int64).max
                out[0].append(np.repeat(ids[lo : lo + 256], real.sum(axis=1)))
                out[1].append(rows[best][real])
                out[2].append(near[real])
        columns = [np.concatenate(x) if x else np.zeros(0, np.int64) for x in out]
        return pa.table({"query_id": columns[0], "id": columns[1], "d2": columns[2]})

    return run


def zcurve_knn_join(r: DataFrame, s: DataFrame, k: int, dims: int, shifts: int = 4) -> DataFrame:
    """Approximate kNN join over shifted Z-curves: the forest with few trees, every row of R a query."""
    return zforest_knn(s, r, k, dims, trees=shifts)


def precision_recall(approx: DataFrame, exact: DataFrame) -> DataFrame:
    """``found, wanted, common, precision, recall`` over (query_id, id) pairs; no answers have no precision."""
    a, e = approx.select("query_id", "id").distinct().withColumn("a", F.lit(1)), exact.select("query_id", "id").distinct().withColumn("e", F.lit(1))
    both = a.join(e, ["query_id", "id"], "full").agg(F.count("a").alias("found"), F.count("e").alias("wanted"), F.count(F.when(F.col("a").isNotNull() & F.col("e").isNotNull(), 1)).alias("common"))
    return both.withColumn("precision", F.round(F.col("common") / F.nullif(F.col("found"), F.lit(0)), 6)).withColumn("recall", F.round(F.col("common") / F.nullif(F.col("wanted"), F.lit(0)), 6))


__all__ = ["attach", "hamming_knn", "hamming_knn_join", "lsh_knn", "pivot_knn_join", "precision_recall", "scan_knn", "zforest_knn"]
