"""What an operator must do on every input: no result columns left out, no candidates left untried, no rows taken for one another."""

import json
import os
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("fragcost.llm.queries")

from fragcost.llm import contextmix, curriculum, jaccard, packing, quality, queries, repeats, toolcalls, vectors  # noqa: E402


def test_mix_query_gives_the_training_positions_in_order(spark, small, monkeypatch):
    rows = queries.op6_mix_sources(spark, small).collect()
    plan = curriculum.mix_plan(spark.read.parquet(f"{small}/documents.parquet")).collect()
    assert Counter((r.doc_id, tuple(r.positions)) for r in rows) == Counter((r.doc_id, tuple(r.positions)) for r in plan)
    first = [r.positions[0] if r.positions else 2 for r in rows]
    assert first == sorted(first) and any(x < 2 for x in first)
    real = curriculum.mix_plan
    monkeypatch.setattr(curriculum, "mix_plan", lambda docs: real(docs, slopes=(0.0, 0.0, 0.0)))
    assert sorted(map(str, queries.op6_mix_sources(spark, small).collect())) != sorted(map(str, rows))


def test_packing_stops_only_when_no_exchange_is_left():
    rnd = random.Random(5)
    hist = Counter(rnd.randint(1, 2048) for _ in range(5000))
    got = packing.swap_search(packing.best_fit(hist, 2048), 2048)
    assert sum(got.values()) > -(-sum(k * n for k, n in hist.items()) // 2048)
    opened = sorted((sum(p), p) for p in got if sum(p) < 2048)
    assert len(opened) > 64
    for low, giver in opened:
        for high, taker in opened:
            if high >= low and (taker != giver or got[giver] > 1):
                step = packing._swap(taker, giver, 2048 - high)
                assert not step or high + step[0] <= low


def test_rows_with_null_or_repeated_ids_are_documents_of_their_own(spark):
    rnd = random.Random(2)
    text = lambda: " ".join(f"w{rnd.randrange(10**6)}" for _ in range(60))
    a, b, c, d, e, f = (text() for _ in range(6))
    rows = [(1, a), (None, b), (None, c), (None, a), (7, d), (7, e), (7, e), (None, None), (None, None), (3, f), (None, f)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    order = lambda r: (r[0] is None, r[0] or 0, r[1] or "")
    want = sorted([(1, a), (None, b), (None, c), (7, d), (7, e), (None, None), (None, None), (3, f)], key=order)
    assert sorted(map(tuple, jaccard.keep_first(docs, k=5, num=80, den=100).collect()), key=order) == want

    shared = a[:200]
    rows = [(2, shared), (None, b + shared), (None, c + d), (5, e), (5, f[:120] + shared), (None, None)]
    got = repeats.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), 100)
    want = [(2, shared), (None, b), (None, c + d), (5, e), (5, f[:120]), (None, None)]
    assert sorted(map(tuple, got.collect()), key=order) == sorted(want, key=order)


def test_levels_of_long_chains_and_of_calls_without_a_conversation(spark):
    def made(calls):
        return json.dumps({"tool_calls": [{"id": i, "name": "f", "arguments": {"x": {"$ref": r}} if r else {}} for i, r in calls]})

    chain = [(f"k{i}", f"k{i - 1}" if i else None) for i in range(70)]
    rows = [(1, 0, "assistant", made(chain)), (None, 0, "assistant", made([("b", "a"), ("a", None), ("c", "d"), ("d", "c"), ("e", "c")])), (0, 0, "assistant", made([("a", "b"), ("b", None)]))]
    got = {(r.conv_id, r.call_id): r.level for r in toolcalls.link_calls(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert [got[1, f"k{i}"] for i in range(70)] == list(range(70))
    assert [got[None, c] for c in "abcde"] == [0, 1, None, None, None] and (got[0, "a"], got[0, "b"]) == (1, 0)


def test_columns_may_have_the_names_that_operators_use(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(60)
    labels = spark.read.parquet(f"{small}/labels.parquet")
    names = ["_n", "_text", "_evidence", "_host", "_path", "_keep", "_quality", "_spans", "_id", "_position", "_positions", "_size", "_row", "_kept", "n", "doc", "key", "size", "other_0", "spans"]
    odd = docs.select("*", *[F.lit(f"{i}").alias(c) for i, c in enumerate(names)])
    for stage in (lambda d: quality.keep_good(d, labels), jaccard.keep_first, repeats.remove_repeats, curriculum.training_order):
        got, plain = stage(odd), stage(docs)
        assert got.columns == odd.columns
        rows = got.collect()
        assert all(r[c] == f"{i}" for r in rows for i, c in enumerate(names))
        key = lambda r: (r.doc_id, r.text or "")
        assert sorted(map(key, rows)) == sorted(map(key, plain.collect()))


def test_suffix_order_gives_the_longest_previous_factors():
    rnd = random.Random(4)
    for _ in range(60):
        t = bytes(rnd.choices(b"ab", k=rnd.randint(1, 70)))
        order = sorted(range(len(t)), key=lambda i: t[i:])
        common = [0] + [len(os.path.commonprefix([t[a:], t[b:]])) for a, b in zip(order, order[1:], strict=False)]
        got, want = repeats.lpf_of_suffixes(np.array(order), np.array(common), 3), repeats.longest_previous_factor(t)
        assert [x if x >= 3 else 0 for x in got] == [x if x >= 3 else 0 for x in want]


def test_search_finds_the_nearest_with_few_reranked_and_asks_once_for_an_id(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet").select("vec_id", "embedding").where("embedding is not null")
    rows = df.collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], dtype=np.float32).astype(float)
    twice = df.coalesce(1).union(df.where("vec_id = 100").coalesce(1))
    got = {}
    for r in vectors.nearest(twice, F.col("vec_id") % 100 == 0, shortlist=32).collect():
        got.setdefault(r.query_id, []).append(r.vec_id)
    hits = total = 0
    for q in ids[ids % 100 == 0]:
        d = np.sqrt(np.square(x - x[ids == q][0]).sum(1))
        d[ids == q] = np.inf
        assert len(got[q]) == 10 and len(set(got[q])) >= 9  # the repeated row 100 may be found twice
        hits += len(set(ids[np.lexsort((ids, d))[:10]]) & set(got[q]))
        total += 10
    assert len(ids) > 10 * 32 and hits / total >= 0.9 and len(got[100]) == len(set(got[100]))


@pytest.mark.parametrize("shortlist", [40, 400])
def test_a_task_holds_the_best_of_all_its_blocks(shortlist):
    rnd = np.random.default_rng(2)
    x = rnd.normal(size=(900, 12))
    x[500:520] = x[0]  # ties go to the smaller id
    aq = vectors.AdditiveQuantizer.fit(x, m=3, k=16)
    codes = aq.encode(x)
    norms, ids = aq.norm(codes), rnd.permutation(900)
    asked = np.concatenate([ids[:30], [5000]])
    q = np.concatenate([x[:30], rnd.normal(size=(1, 12))])
    held = vectors._Best(asked, 10)
    rows = [[] for _ in asked]
    for lo in (0, 300, 600):
        b = slice(lo, lo + 300)
        held.meet(aq, q, ids[b], x[b], codes[b], norms[b], shortlist)
        rough = aq.scores(q, codes[b], norms[b])
        rough[asked[:, None] == ids[b]] = np.inf
        for i, r in enumerate(rough):
            listed = [j for j in np.argsort(r, kind="stable")[:shortlist] if np.isfinite(r[j])]
            rows[i] += [(np.sqrt(np.square(x[b][j] - q[i]).sum()), ids[b][j]) for j in listed]
    for i, r in enumerate(rows):
        assert held.ids[i].tolist() == [j for _, j in sorted(r)[:10]] and held.score[i].tolist() == [d for d, _ in sorted(r)[:10]]


def test_the_weights_are_learnt_from_training_texts(spark, small):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    total = lambda n: contextmix.score(docs, sample=n).where("held_out").agg(F.sum("score")).first()[0]
    assert total(256) > total(0)
