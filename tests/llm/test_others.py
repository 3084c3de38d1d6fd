"""Vector operators and tool-call linking against brute force."""

import json
import math

import numpy as np
import pytest

pytest.importorskip("fragcost.llm.queries")

from pyspark.sql import functions as F  # noqa: E402

from fragcost.llm import toolcalls, vectors  # noqa: E402

ROW = "vec_id long, embedding array<float>, label int"


@pytest.fixture(scope="module")
def rows(spark, small):
    got = [(r.vec_id, r.embedding, r.label) for r in spark.read.parquet(f"{small}/embeddings.parquet").collect()]
    hot = got[0][1]
    near = lambda i: [x + 0.01 * math.sin(i * 7 + j) for j, x in enumerate(hot)]
    return got + [(1000 + i, hot, 1) for i in range(30)] + [(2000 + i, near(i), 1) for i in range(30)] + [(3000, None, 1), (3001, [0.0] * 64, 1), (3002, [float("nan")] * 64, 1), (3003, [None] * 64, 1), (None, hot, 1)]


def test_search(spark, rows):
    df = spark.createDataFrame(rows, ROW).withColumn("score", F.lit("x"))
    got = {}
    for r in vectors.nearest(df, F.col("vec_id") % 100 == 0).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    good = [(i, v) for i, v, _ in rows if i is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    ids, x = np.array([i for i, _ in good]), np.array([v for _, v in good], dtype=np.float32).astype(float)
    hits = total = 0
    for q in ids[ids % 100 == 0]:
        d = np.sqrt(np.square(x - x[ids == q][0]).sum(1))
        d[ids == q] = np.inf
        want = ids[np.lexsort((ids, d))[:10]]
        mine = sorted(got[q])
        assert [m[0] for m in mine] == list(range(1, 11)) and [m[2] for m in mine] == pytest.approx([d[ids == m[1]][0] for m in mine])
        hits += len(set(want) & {m[1] for m in mine})
        total += 10
    assert hits / total >= 0.95
    assert vectors.nearest(spark.createDataFrame([], ROW), F.lit(True)).count() == 0


def test_near_duplicates(spark, rows):
    got = {r.vec_id: r for r in vectors.near_duplicates(spark.createDataFrame(rows, ROW).withColumn("n", F.lit(1)), per_cell=20, block=16).collect()}
    good = [(i, v) for i, v, _ in rows if i is not None and v and None not in v and np.isfinite(v).all() and np.any(v)]
    ids, x = np.array([i for i, _ in good]), np.array([v for _, v in good], dtype=np.float32).astype(float)
    u = x / np.linalg.norm(x, axis=1)[:, None]
    hit = u @ u.T >= 0.95
    np.fill_diagonal(hit, False)
    label = ids.copy()
    while True:
        new = np.array([min([label[i], *label[hit[i]]]) for i in range(len(ids))])
        if (new == label).all():
            break
        label = new
    for i, v in enumerate(ids):
        assert (got[v].n_links, got[v].component_id, got[v].kept) == (hit[i].sum(), label[i], v == label[i])
    assert all(got[v].n_links == 0 for v in (3000, 3001, 3002, 3003, None)) and len(got) == len(rows)
    assert vectors.near_duplicates(spark.createDataFrame([], ROW)).count() == 0


def test_near_duplicates_write_each_vector_a_few_times(spark):
    from pathlib import Path

    from fragcost.lineage import ensure_checkpoint_dir

    rnd = np.random.default_rng(5)
    x = rnd.normal(size=(2400, 64)).astype(np.float32)
    x = np.concatenate([x, x[:600] + rnd.normal(scale=0.2, size=(600, 64)).astype(np.float32)])
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    folder = Path(ensure_checkpoint_dir(spark).removeprefix("file:"))
    written = lambda: {f: f.stat().st_size for f in folder.rglob("*") if f.is_file()}
    before = written()
    got = {r.vec_id: r.n_links for r in vectors.near_duplicates(df, per_cell=30, block=64, round_bytes=200_000).collect()}  # four rounds
    assert sum(n for f, n in written().items() if f not in before) < 4 * x.nbytes
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    want = (u @ u.T >= 0.95).sum(1) - 1
    assert [got[i] for i in range(len(x))] == want.tolist() and 400 < want.sum()


def test_multi_sequence_is_in_order():
    rnd = np.random.default_rng(1)
    a, b = rnd.random(9), rnd.random(7)
    seen = [a[i] + b[j] for i, j in vectors.multi_sequence(a, b, 1.2)]
    assert seen == sorted(seen) and len(seen) == (a[:, None] + b <= 1.2).sum()


ADD = {"add": {"type": "object", "properties": {"a": {"type": "number"}, "b": {"type": "number"}}, "required": ["a", "b"], "additionalProperties": False}}
CHAT = "conv_id long, turn long, role string, text string"


def test_tool_calls(spark):
    j = json.dumps
    rows = [
        (1, 0, "user", "hi"), (1, 1, "assistant", 'hello "x"'),
        (1, 2, "assistant", j({"tool_calls": [{"id": "k1", "name": "add", "arguments": {"b": 1, "a": 2}}, {"id": "k2", "function": {"name": "add", "arguments": j({"a": {"$ref": "k1"}, "b": 3})}}, {"id": "k3", "name": "add", "arguments": {"a": {"$ref": "k2"}, "b": {"$ref": "zz"}}}]})),
        (1, 3, "tool", j({"tool_call_id": "k1", "content": 3})), (1, 4, "tool", j({"tool_call_id": "k2", "content": {"z": 1, "a": [1]}})), (1, 5, "tool", j({"tool_call_id": "k2", "content": 9})), (1, 6, "tool", "stray"),
        (2, 0, "user", None), (2, 1, "assistant", j({"tool_calls": [{"id": "c1", "name": "add", "arguments": {"a": {"$ref": "c2"}, "b": "x"}}, {"id": "c2", "name": "add", "arguments": {"a": {"$ref": "c1"}, "b": 1}}, {"name": "nope"}]})), (None, None, None, None),
    ]
    got = {(r.conv_id, r.call_id, r.status): r for r in toolcalls.link_calls(spark.createDataFrame(rows, CHAT), ADD).collect()}
    assert got[1, "k1", "linked"].json == '{"call":{"arguments":{"a":2,"b":1},"name":"add"},"id":"k1","result":3}'
    assert [got[1, k, s].level for k, s in (("k1", "linked"), ("k2", "linked"), ("k3", "unanswered"))] == [0, 1, 2]
    assert got[1, "k3", "unanswered"].errors == ["unknown reference zz"] and got[2, "c1", "unanswered"].level is None
    assert got[2, "turn-0", "unanswered"].n_errors == 1 and (1, "k2", "repeated") in got and (1, None, "unnamed") in got
    assert all(json.loads(r.json) for r in got.values())
    assert toolcalls.link_calls(spark.createDataFrame([], CHAT)).count() == 0


def test_every_turn_of_the_table_is_linked(spark, small):
    t = spark.read.parquet(f"{small}/conversations.parquet")
    users = t.where("role = 'user'").count()
    said = {(r.conv_id, r.turn) for r in t.where("role = 'assistant'").collect()}
    asked = {(r.conv_id, r.turn) for r in t.where("role = 'user'").collect()}
    got = toolcalls.link_calls(t).groupBy("status").count().collect()
    n = {r.status: r["count"] for r in got}
    assert n.get("linked", 0) == sum((c, k + 1) in said for c, k in asked) and n.get("linked", 0) + n.get("unanswered", 0) == users
