"""Inputs that gather under one id, leave the usual ranges or have fewer rows than asked for."""

import collections

import numpy as np
import pytest
from pyspark.sql import functions as F

from bitnear.llm import ann, langid, packing, topk
from tests.llm.conftest import text
from tests.llm.test_operators import whole_ids


def brute_top(rows, k, scale=256):
    ints = {i: [int(np.floor(scale * x)) for x in v] for i, v in rows}
    out = []
    for q in ints:
        if q % 50 == 0:
            scores = sorted(((-sum(a * b for a, b in zip(ints[q], v, strict=True)), i) for i, v in ints.items() if i != q))[:k]
            out += [(q, n + 1, i, -s) for n, (s, i) in enumerate(scores)]
    return sorted(out)


@pytest.mark.parametrize("size", [1.0, 1e5, 1e7, 1e8])
def test_top_k_of_large_components(spark, size):
    """1e7 gives scores that fit a long by a hair, 1e8 scores that don't: they are held at its ends, ranks stay true."""
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.uniform(-size, size, 4)]) for i in range(101)] + [(150, [size] * 4), (151, [size] * 4), (152, [-size] * 4)]
    found = topk.top_five(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    ends = (1 << 63) - 1
    want = [(q, n, i, max(-ends - 1, min(ends, s))) for q, n, i, s in brute_top(rows, 5)]
    assert sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in found) == want


def test_top_k_of_equal_vectors(spark):
    df = spark.createDataFrame([(i, [0.25, 0.5]) for i in range(151)], "vec_id long, embedding array<double>")
    found = topk.top_five(df).collect()
    assert sorted((r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in found) == brute_top([(i, [0.25, 0.5]) for i in range(151)], 5)


@pytest.mark.parametrize("n", [1, 2, 12, 21, 22, 30])
def test_all_candidates_where_there_are_few(spark, n):
    rng = np.random.default_rng(n)
    rows = [(i, [float(x) for x in rng.normal(size=64)]) for i in range(n)]
    found = collections.defaultdict(list)
    for r in ann.twenty_nearest(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect():
        found[r["query_id"]].append((r["rank"], r["vec_id"]))
    vectors = {i: np.array(v) for i, v in rows}
    for q in range(0, n, 20):
        assert len(found[q]) == min(20, n - 1)
        if n <= 21:
            order = sorted((i for i in vectors if i != q), key=lambda i: (-float((vectors[i] * vectors[q]).sum()), i))
            assert [i for _, i in sorted(found[q])] == order


def test_null_and_repeated_ids_spread_over_shards(spark):
    """A third of all rows under the null id and a third equal in id and text: no shard gets more than its share."""
    rows = [(None, text(i, 20)) for i in range(3000)] + [(7, text(1, 20))] * 3000 + [(100 + i, text(i, 20)) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    pieces = packing.pack_documents(docs, per_shard=500).collect()
    by_shard = collections.Counter(r["sequence_id"] >> 32 for r in pieces)
    assert len(by_shard) == 18 and max(by_shard.values()) < 3 * len(pieces) / 18
    assert sum(r["length"] for r in pieces) == sum(len(b) // 4 for b in whole_ids([t for _, t in rows]))


def test_a_shard_is_packed_in_bounded_parts(spark):
    docs = spark.createDataFrame([(i, text(i, 20)) for i in range(300)], "doc_id long, text string").coalesce(1)
    pieces = packing.pack_documents(docs, per_shard=10).collect()
    sizes = collections.Counter()
    for r in pieces:
        sizes[r["sequence_id"]] += r["length"]
    assert all(n == 2048 or n & (n - 1) == 0 for n in sizes.values())
    assert sum(sizes.values()) == sum(len(b) // 4 for b in whole_ids([text(i, 20) for i in range(300)]))


def test_prompts_bear_no_loss(spark):
    turns = [(c, t, ("user", "assistant")[t % 2], text(100 * c + t, 20 + 7 * t)) for c in range(40) for t in range(6)] + [(None, 0, "assistant", "alone"), (3, 6, "assistant", None)]
    conversations = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")
    rows = packing.instructions(conversations)
    assert rows.count() == 122
    limits = packing.Limits(tokens=512, segments=8, loss=200)
    pieces = packing.pack_documents(rows, limits=limits, prompt="prompt").collect()
    totals = collections.defaultdict(lambda: [0, 0, 0])
    for r in pieces:
        for k, n in enumerate((r["length"], 1, r["n_loss"])):
            totals[r["sequence_id"]][k] += n
    assert all(a <= 512 and b <= 8 and c <= 200 for a, b, c in totals.values())
    answers = [r["text"] for r in rows.collect()]
    assert sum(r["n_loss"] for r in pieces) == sum(len(b) // 4 for b in whole_ids(answers))
    assert sum(r["n_loss"] for r in pieces) < sum(r["length"] for r in pieces)
    own = sorted((r for r in pieces if r["doc_id"] is None), key=lambda r: r["start"])
    assert b"".join(r["ids"] for r in own) == whole_ids(["alone"])[0]


def test_the_language_sample_is_bounded(spark):
    """Repeated rows count once, other texts under the same id are drawn like others, and languages are bounded."""
    rows = [(1, "the same text again and again", "en")] * 2000 + [(1, f"another text number {i}", "en") for i in range(500)]
    rows += [(10 + i, f"ein deutscher satz {i}", "de") for i in range(50)] + [(1000 + i, "x y z", f"l{i}") for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    found = langid.sample(docs, sample_docs=20, most_languages=3).collect()
    by_lang = collections.Counter(r["lang"] for r in found)
    assert len(by_lang) == 3 and by_lang["en"] <= 20 and by_lang["de"] == 20
    assert len({r["text"] for r in found if r["lang"] == "en"}) == by_lang["en"]


def brute_bits(samples, order, least_seen, texts):
    """Code lengths by a plain coder: dictionaries of contexts, escapes with exclusion, one byte at a time."""
    streams = {name: [t.encode().lower() for t in texts_] for name, texts_ in samples.items()}
    known = sorted({b for ts in streams.values() for t in ts for b in t})
    n_sym = len(known) + 1
    symbol = lambda b: known.index(b) if b in known else len(known)
    counts = {name: collections.defaultdict(collections.Counter) for name in streams}
    for name, ts in streams.items():
        for t in ts:
            for k, b in enumerate(t):
                for d in range(order + 1):
                    if k >= d:
                        counts[name][t[k - d : k]][b] += 1
    kept = {b""}
    for d in range(1, order + 1):
        level = {c for name in counts for c, n in counts[name].items() if len(c) == d and sum(n.values()) >= least_seen}
        kept |= {c for c in level if c[1:] in kept}

    def probs(name, context):
        lower = probs(name, context[1:]) if context else [1 / n_sym] * n_sym
        seen = collections.Counter({symbol(b): n for b, n in counts[name][context].items()})
        total = sum(seen.values())
        escape = len(seen) / (total + len(seen)) if total else 1.0
        left = [0.0 if k in seen else p for k, p in enumerate(lower)]
        rest = sum(left)
        escape = escape if rest > 0 else 0.0
        return [(1 - escape) * seen[k] / max(1, total) + escape * left[k] / (rest or 1.0) for k in range(n_sym)]

    out = []
    for raw in (t.encode().lower() for t in texts):
        row = []
        for name in sorted(streams):
            bits = 0.0
            for k, b in enumerate(raw):
                context = next(raw[k - d : k] for d in range(min(k, order), -1, -1) if raw[k - d : k] in kept and all(raw[j:k] in kept for j in range(k - d, k)))
                bits -= np.log2(max(1e-30, probs(name, context)[symbol(b)]))
            row.append(bits)
        out.append(row)
    return np.array(out)


def test_code_lengths_are_those_of_a_plain_coder():
    samples = {"en": [text(i, 25) for i in range(6)], "xx": ["abra cadabra " * 4, "ñu ñandú abra"], "yy": ["zz"]}
    texts = ["the man of abra", "", "ñandú? 12", "zzz", text(50, 12)]
    for order, least in ((3, 2), (2, 1), (0, 1)):
        trees = langid.ContextTrees(samples, order=order, least_seen=least)
        assert trees.code_lengths([t.encode().lower() for t in texts]) == pytest.approx(brute_bits(samples, order, least, texts), rel=1e-4)


def test_top_k_sends_no_exploded_blocks(spark, monkeypatch):
    plans, kept = [], topk.stage

    def recorded(df, tag):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return kept(df, tag)

    monkeypatch.setattr(topk, "stage", recorded)
    rows = [(i, [float(i % 7), float(i % 5)]) for i in range(120)]
    topk.top_five(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    assert sum("group#" in p for p in plans) == 2
    assert not any("BroadcastHashJoin [q_block" in line and "group#" in line for p in plans for line in p.splitlines())
