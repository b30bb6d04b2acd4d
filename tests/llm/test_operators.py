import collections
import hashlib
import math
import zlib

import numpy as np
import pytest

from bitnear.llm import ann, bloom, langid, line_dedup, lm_scoring, mixing, near_dedup, ngram_trie, packing, token_counts, token_store, topk
from bitnear.llm.tokens import codec
from tests.llm.conftest import text

BLANK = " \t\n\x0b\x0c\r"


def as_rows(df, *cols):
    return sorted((tuple(r) for r in df.select(*cols).collect()), key=repr)


# --- tokens, store, packing


def whole_ids(texts):
    t = codec().tokenizer
    return [np.array([*t.encode(x or "", add_special_tokens=False).ids, 1], "<u4").tobytes() for x in texts]


def test_chunked_ids_are_the_tokenizers(odd_docs):
    texts = [r["text"] for r in odd_docs.collect()] + ["Don't 'tis ΑΣ ΣΑ Σ. İI x's we'LL a b ﬁ K Å é É <|EndOfText|>" * 2, "a" * 300, "日本語 テキスト１２３"]
    assert [b + np.array([1], "<u4").tobytes() for b in codec().encode(texts)] == whole_ids(texts)


def test_random_texts_have_the_tokenizers_ids():
    import random

    rng = random.Random(1)
    pool = "abcXYZ019 _-.,'\u2019\xe9\xc9e\u0301\xdf\u03a3\u0391\xb2\xbd\u2167\u4e00\u65e5\u0661\xa0\x85\t\u0130tsde 'll're'd#<|>\xaa\xba\u200d\u01c5\ufb01"
    texts = ["".join(rng.choice(pool) for _ in range(rng.randint(0, 60))) for _ in range(3000)]
    assert [b + np.array([1], "<u4").tobytes() for b in codec().encode(texts)] == whole_ids(texts)


def test_store_round_trip(spark, odd_docs, tmp_path):
    path = str(tmp_path / "store")
    token_store.write_store(odd_docs, path)
    found = token_store.read_store(spark, path).orderBy("start").collect()
    rows = sorted(odd_docs.collect(), key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0))
    expected = whole_ids([r["text"] for r in rows])
    assert [bytes(r["ids"]) for r in found] == expected and [r["doc_id"] for r in found] == [r["doc_id"] for r in rows]
    assert [r["start"] for r in found] == list(np.cumsum([0, *[len(b) // 4 for b in expected]])[:-1])
    assert token_store.damaged_parts(spark, path).count() == 0
    held = spark.read.parquet(path).where("kind = 'record'").selectExpr("sum(length(payload)) as n").first()["n"]
    assert held < sum(map(len, expected)) / 2  # the long text lies there once, two bytes an id


def test_empty_store(spark, no_docs):
    assert token_store.stored_documents(no_docs).count() == 0
    assert packing.pack_documents(no_docs).count() == 0


def test_packing_covers_every_id(odd_docs):
    pieces = packing.pack_documents(odd_docs).collect()
    assert sum(r["length"] for r in pieces) == sum(len(b) // 4 for b in whole_ids([r["text"] for r in odd_docs.collect()]))
    by_sequence = collections.defaultdict(list)
    for r in pieces:
        assert len(r["ids"]) == 4 * r["length"]
        by_sequence[r["sequence_id"]].append(r)
    for rows in by_sequence.values():
        rows.sort(key=lambda r: r["offset"])
        assert [r["offset"] for r in rows] == list(np.cumsum([0, *[r["length"] for r in rows]])[:-1])
        size = sum(r["length"] for r in rows)
        assert size == 2048 or size & (size - 1) == 0
        assert len(rows) <= packing.Limits().segments
    whole = {}
    for r in sorted((r for r in pieces if r["doc_id"] == 6), key=lambda r: r["start"]):
        whole[6] = whole.get(6, b"") + r["ids"]
    assert whole[6] == whole_ids([next(x["text"] for x in odd_docs.collect() if x["doc_id"] == 6)])[0]


def test_pack_keeps_all_three_limits():
    rng = np.random.default_rng(4)
    lengths = rng.integers(1, 90, 200).tolist()
    loss = [np.concatenate([[0], np.cumsum(rng.integers(0, 2, n))]) for n in lengths]
    for cut in (True, False):
        limits = packing.Limits(tokens=128, segments=5, loss=50)
        seen = [0] * len(lengths)
        for placed in packing.pack(lengths, loss, limits, cut):
            assert sum(n for _, _, n in placed) <= 128 and len(placed) <= 5
            assert sum(loss[i][a + n] - loss[i][a] for i, a, n in placed) <= 50
            for i, _, n in placed:
                seen[i] += n
        assert seen == lengths


# --- lines, near copies


def brute_lines(docs):
    def key(line):
        return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in line.strip(BLANK))

    holders = collections.defaultdict(set)
    for i, t in docs:
        if i is not None:
            for line in (t or "").split("\n"):
                holders[key(line)].add(i)
    out = []
    for i, t in docs:
        lines = (t or "").split("\n")
        kept = [x for x in lines if i is None or not (len(key(x)) >= 10 and len(holders[key(x)]) >= 2 and i != min(holders[key(x)]))]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return sorted(out, key=repr)


def test_line_dedup(odd_docs, no_docs):
    docs = [(r["doc_id"], r["text"]) for r in odd_docs.collect()]
    assert as_rows(line_dedup.line_digest(odd_docs), "doc_id", "n_lines", "n_dropped", "kept_sha256") == brute_lines(docs)
    assert line_dedup.dedup_lines(odd_docs).columns == [*odd_docs.columns, "n_lines", "n_dropped"]
    assert line_dedup.line_digest(no_docs).count() == 0


def test_bloom_pair_has_no_false_negatives(spark):
    keys = [k for k in range(3000)] + [k for k in range(0, 3000, 3)]
    df = spark.createDataFrame([(k,) for k in keys], "k long").repartition(5)
    packed = bloom.build(df, 1 << 16, lambda b: near_dedup._id_hashes(b.column(0).to_numpy()))
    held = bloom.holds(packed, near_dedup._id_hashes(np.arange(3000)), 1 << 16)
    assert held[::3].all() and held.mean() < 0.6


def brute_components(docs):
    sets = {}
    for i, t in docs:
        if i is not None:
            w = (t or "").encode().lower().split()
            sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    label = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                    label[a] = label[b] = min(label[a], label[b])
    return {i: (len(sets[i]), label[i]) for i in sets}


def test_near_dedup(spark, odd_docs, no_docs):
    base = text(5, 120).split()
    rows = [(100 + k, " ".join(base[: 100 - k] + base[101 - k :] + [f"w{k}"] * (k % 3))) for k in range(30)]
    rows += [(200, " ".join(base)), (201, " ".join(base).upper()), (300, "two words"), (301, "Two  words"), (302, "")]
    docs = [(r["doc_id"], r["text"]) for r in odd_docs.collect()] + rows
    df = spark.createDataFrame(docs, "doc_id long, text string")
    expected = brute_components(docs)
    for r in near_dedup.near_duplicates(df).collect():
        if r["doc_id"] is not None:
            assert (r["n_shingles"], r["component_id"]) == expected[r["doc_id"]], r
            assert r["kept"] == (r["doc_id"] == r["component_id"])
        else:
            assert r["component_id"] is None and r["kept"]
    assert near_dedup.near_duplicates(no_docs).count() == 0


def test_cells_find_what_all_pairs_find():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 62, 200).astype(np.uint64)
    sets = [np.unique(np.concatenate([base[rng.random(200) < 0.9], rng.integers(0, 1 << 62, 10).astype(np.uint64)])) for _ in range(60)]
    sketches = np.stack([near_dedup.odd_sketch(near_dedup.min_hashes(x)) for x in sets])
    label = list(range(60))

    def root(x):
        while label[x] != x:
            x = label[x]
        return x

    for i, j in near_dedup.linked(sets, sketches, np.arange(60), np.arange(60), 75):
        label[root(i)] = root(j)
    for i in range(60):
        for j in range(i):
            both = len(np.intersect1d(sets[i], sets[j]))
            if 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                assert root(i) == root(j)


def test_odd_sketch_estimates_similarity():
    rng = np.random.default_rng(1)
    for share in (0.75, 0.9):
        errors = []
        for _ in range(40):
            both, own = int(1000 * share), int(500 * (1 - share))
            x = rng.integers(0, 1 << 62, both + 2 * own).astype(np.uint64)
            a, b = near_dedup.min_hashes(x[: both + own]), near_dedup.min_hashes(np.concatenate([x[:both], x[both + own :]]))
            ones = np.bitwise_count((near_dedup.odd_sketch(a) ^ near_dedup.odd_sketch(b)).view(np.uint64)).sum()
            assert ones <= near_dedup.MOST_ONES
            errors.append(near_dedup.estimated_similarity(ones) - share)
        assert abs(np.mean(errors)) < 0.03


# --- vectors


@pytest.fixture(scope="module")
def embeddings(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    rows = [(i, [float(np.float32(v)) for v in x[i]]) for i in range(400)]
    rows += [(400 + i, rows[20][1]) for i in range(60)]  # ties
    rows += [(500, None), (501, [float("nan")] * 16), (502, [None, *[0.5] * 15]), (503, [0.0] * 16), (504, []), (None, rows[0][1]), (50, rows[50][1]), (550, [0.1] * 9), (505, [float("inf")] * 16)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>")


def valid(embeddings, nonzero):
    out = {}
    for r in embeddings.collect():
        v = r["embedding"]
        if r["vec_id"] is not None and v and all(x is not None and math.isfinite(x) for x in v) and (not nonzero or any(v)):
            out[r["vec_id"]] = v + [0.0] * (16 - len(v))
    return out


def test_exact_top_k(spark, embeddings):
    rows = {i: [math.floor(256 * x) for x in v] for i, v in valid(embeddings, False).items()}
    expected = []
    for q in rows:
        if q % 50 == 0:
            best = sorted(((-sum(a * b for a, b in zip(rows[q], v)), i) for i, v in rows.items() if i != q))[:5]
            expected += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    # a short vector is padded after the floor of its components
    assert as_rows(topk.top_five(embeddings), "query_id", "rank", "vec_id", "score") == sorted(expected, key=repr)
    few = spark.createDataFrame([(0, [1.0]), (1, [2.0])], "vec_id long, embedding array<float>")
    assert as_rows(topk.top_five(few), "query_id", "rank", "vec_id", "score") == [(0, 1, 1, 131072)]
    assert topk.top_five(few.where("false")).count() == 0


def test_approximate_neighbours(embeddings):
    rows = valid(embeddings, True)
    found = collections.defaultdict(list)
    for r in ann.twenty_nearest(embeddings).orderBy("query_id", "rank").collect():
        found[r["query_id"]].append((r["vec_id"], r["score"]))
    hits = total = 0
    for q in rows:
        if q % 20 == 0:
            best = sorted(((-sum(a * b for a, b in zip(rows[q], v)), i) for i, v in rows.items() if i != q))[:20]
            hits += len({i for _, i in best} & {i for i, _ in found[q]})
            total += 20
            for i, s in found[q]:
                assert s == pytest.approx(sum(a * b for a, b in zip(rows[q], rows[i])), abs=1e-12)
            assert found[q] == sorted(found[q], key=lambda x: (-x[1], x[0]))
    assert hits / total >= 0.9
    assert ann.twenty_nearest(embeddings.where("false")).count() == 0


# --- mixing


def test_poisson_inversion(spark):
    for rate in (0.3, 1.0, 7.5):
        from pyspark.sql import functions as F

        got = [r["n"] for r in spark.range(200).select(mixing.poisson_at((F.col("id") + 0.5) / 200, F.lit(rate)).alias("n")).collect()]
        for k, n in enumerate(got):
            u, cdf, term, want = (k + 0.5) / 200, math.exp(-rate), math.exp(-rate), 0
            while cdf <= u:
                want += 1
                term *= rate / want
                cdf += term
            assert n == want


def test_mixture_meets_its_weights(spark, odd_docs, no_docs):
    rows = [(i, "x" * 100, "en", "a" if i % 3 else "b", 100) for i in range(3000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, copy long")
    out = mixing.mix(df, {"a": 1.0, "b": 3.0})
    assert out.columns == [*df.columns, "copy", "n_copies", "shuffle_key"]
    n = collections.Counter(r["source"] for r in out.toDF(*[f"c{k}" for k in range(5)], "k", "n", "s").selectExpr("c3 as source").collect())
    assert n["b"] / (n["a"] + n["b"]) == pytest.approx(0.75, abs=0.03) and sum(n.values()) == pytest.approx(3000, rel=0.1)
    heavy = mixing.mix(df.where("source = 'b'").limit(20), {"b": 1.0}, size=20 * 100 * 40.0)
    assert heavy.count() == pytest.approx(800, rel=0.15)
    assert mixing.mix(odd_docs).count() >= 0 and mixing.mix(no_docs).count() == 0 and mixing.mix(df, {}).count() == 0


# --- counts, languages, scores


def test_token_counts(odd_docs, no_docs):
    counter = token_counts._counter(None)
    score = {}
    for rank, piece in enumerate(token_counts.vocabulary(__import__("bitnear._tokenizer_assets", fromlist=["path"]).path("piece_bpe_32k.model")), 1):
        score.setdefault(piece, -math.log(rank))
    total = math.log(sum(1 / r for r in range(1, len(score) + 1)))

    def brute(word):
        w = token_counts.MARK + word
        best = [(0.0, 0)]
        for end in range(1, len(w) + 1):
            n = len(w[end - 1].encode())
            top = (best[end - 1][0] + token_counts.UNKNOWN_SCORE * n, best[end - 1][1] + n)
            for at in range(end - 1, -1, -1):
                if w[at:end] in score and best[at][0] + score[w[at:end]] - total >= top[0]:
                    top = (best[at][0] + score[w[at:end]] - total, best[at][1] + 1)
            best.append(top)
        return best[-1][1]

    docs = {(r["doc_id"], r["text"]): None for r in odd_docs.collect() if len(r["text"] or "") < 5000}
    found = {}
    for r in token_counts.count_tokens(odd_docs).collect():
        found.setdefault(r["doc_id"], r["n_tokens"])
    for i, t in docs:
        assert found[i] == sum(brute(w) for w in (t or "").split())
    assert counter.count([None, "", " \n"]) == ([0, 0, 0], [0, 0, 0])
    assert token_counts.count_tokens(no_docs).count() == 0


def test_context_trees_are_distributions():
    trees = langid.ContextTrees({"x": ["abab abba", "aab"], "y": ["zzz yzy", "ab"]}, least_seen=1)
    p = np.exp2(-trees.bits[:-1, : trees.n_symbols].astype(float)) if len(trees.bits) > len(trees.child) else np.exp2(-trees.bits[:, : trees.n_symbols].astype(float))
    assert np.allclose(p.sum(axis=1), 1, atol=1e-4)
    one = trees.code_lengths([b"abab", b"zyz", b""])
    assert one[0].argmin() == 0 and one[1].argmin() == 1 and not one[2].any()
    assert np.allclose(one, np.vstack([trees.code_lengths([t]) for t in (b"abab", b"zyz", b"")]))


def test_language_id(spark, odd_docs, no_docs):
    de = "der die das und nicht ist ein eine zu mit auf für sich den".split()
    rng = np.random.default_rng(1)
    rows = [(i, " ".join(rng.choice(de, 40)) if i % 2 else text(i, 40), "de" if i % 2 else "en") for i in range(120)]
    rows += [(200, None, "en"), (201, "123 !", "en"), (None, text(3, 30), "en"), (202, "", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    for r in langid.language_digest(df).collect():
        if r["doc_id"] is None or r["doc_id"] < 200:
            assert r["lang_pred"] == ("de" if r["doc_id"] and r["doc_id"] % 2 else "en") and 0.5 < r["score"] <= 1
            assert r["doc_id"] is None or r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)
        else:
            assert (r["lang_pred"], r["score"]) == ("und", 0.0)
    assert langid.language_digest(no_docs).count() == 0
    assert {r["lang_pred"] for r in langid.language_digest(df.selectExpr("doc_id", "text", "cast(null as string) as lang")).collect()} == {"und"}
    assert langid.identify(odd_docs, langid.fit(odd_docs)).columns == [*odd_docs.columns, "lang_pred", "score"]


def test_elias_fano():
    rng = np.random.default_rng(7)
    for n, universe in ((1, 1), (5, 10), (1000, 1200), (1000, 1 << 40), (300, 300_000)):
        values = np.sort(rng.choice(min(universe, 1 << 20), min(n, universe), replace=False)) * max(1, universe >> 20)
        ef = ngram_trie.EliasFano.of(values, universe)
        assert (ef.access(np.arange(len(values))) == values).all()
        assert (ef.find(values) == np.arange(len(values))).all()
        missing = np.setdiff1d(rng.integers(0, universe, 500), values)
        assert (ef.find(missing) == -1).all()
    assert ngram_trie.EliasFano.of(np.zeros(0, np.int64), 10).find(np.array([3])).tolist() == [-1]


def test_lm_scoring(spark, odd_docs, no_docs):
    rows = [(i, text(i % 40, 60 + i)) for i in range(120)] + [(500, None), (501, ""), (501, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    train, counts = [], collections.Counter()
    for i, t in rows:
        tokens = [*(t or "").lower().split(), ""]
        if zlib.crc32(str(i).encode()) % 7 != 2:
            counts.update(tokens)
            train.append(tokens)
    n, v = sum(counts.values()), len(counts)
    by_id = dict(rows)
    better = []
    for r in lm_scoring.score_digest(df).collect():
        tokens = [*(by_id[r["doc_id"]] or "").lower().split(), ""]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(tokens), sum(counts[w] > 0 for w in tokens), n)
        assert r["base_score"] == pytest.approx(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens), rel=1e-9)
        better.append(r["score"] > r["base_score"])
    assert np.mean(better) > 0.8
    assert lm_scoring.score_digest(no_docs).count() == 0
    assert lm_scoring.score_digest(odd_docs).count() == odd_docs.count()


def test_lm_scoring_keeps_ngrams_at_any_size(spark, monkeypatch):
    """Many tokens around a few rare phrases: they are kept by their count, not by their share of all tokens."""
    rare = "blue ox walks"
    rows = [(i, " ".join([text(i, 4000), rare] if i % 40 == 0 else [text(i, 4000)])) for i in range(120)]
    rows += [(1000, rare), (1001, None), (1002, "once only here"), (1003, "once only here")]
    ngrams = [collections.Counter() for _ in range(3)]
    tokens_of = {i: ["<s>", *(t or "").lower().split(), ""] for i, t in rows}
    for i, tokens in tokens_of.items():
        if zlib.crc32(str(i).encode()) % 7 != 2:
            for k in range(3):
                ngrams[k].update(tuple(tokens[j : j + k + 1]) for j in range(len(tokens) - k))
    after = collections.defaultdict(list)
    for k in (1, 2):
        for gram, n in ngrams[k].items():
            if n >= 2:
                after[gram[:-1]].append(n - 0.75)
    total, words = sum(n for g, n in ngrams[0].items() if g != ("<s>",)), len(ngrams[0]) - 1

    def prob(gram):
        context, n = gram[:-1], ngrams[len(gram) - 1][gram]
        if not context:
            return (n + 1) / (total + words + 1)
        seen = ngrams[len(context) - 1][context]
        if len(context) == 2 and seen < 2:
            return prob(gram[1:])
        left = max(1 - sum(after[context]) / max(1, seen), 1e-9)
        return (n - 0.75) / seen * (n >= 2) + left * prob(gram[1:])

    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    found = {}
    for chunk in (lm_scoring.CHUNK, 5_000):
        monkeypatch.setattr(lm_scoring, "CHUNK", chunk)
        monkeypatch.setattr(lm_scoring, "SHARD_TOKENS", max(chunk, 50_000))
        got = {r["doc_id"]: r["score"] for r in lm_scoring.score_digest(df).collect()}
        for i, tokens in tokens_of.items():
            want = sum(math.log10(prob(tuple(tokens[max(0, j - 2) : j + 1]))) for j in range(1, len(tokens)))
            assert got[i] == pytest.approx(want, abs=4e-4 * len(tokens))
        assert found.setdefault("scores", got) == pytest.approx(got, rel=1e-12)
