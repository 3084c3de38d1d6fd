"""What operators must do to fit larger tables."""

import numpy as np
import pytest

pytest.importorskip("fragcost.llm.queries")

from fragcost.llm import vectors  # noqa: E402


def test_all_queries_are_scored_at_once_against_sums_of_codewords():
    rng = np.random.default_rng(2)
    x, q = rng.standard_normal((300, 8)), rng.standard_normal((5, 8))
    aq = vectors.AdditiveQuantizer.fit(x, m=4, k=16)
    codes = aq.encode(x)
    sums = sum(aq.books[i][codes[:, i]] for i in range(4))
    want = np.square(q[:, None] - sums).sum(2) - np.square(q).sum(1)[:, None]
    assert aq.scores(q, codes, aq.norm(codes)) == pytest.approx(want, abs=1e-3)


def test_anchors_leave_in_small_batches_and_count_once_more(monkeypatch):
    """What a task holds of anchors is written piece by piece, and repeats across pieces of input are still settled."""
    import pyarrow as pa

    from fragcost.llm import repeats

    monkeypatch.setattr(repeats, "ROWS", 50)
    rng = np.random.default_rng(4)
    text = "".join(chr(97 + i) for i in rng.integers(0, 26, 20_000))
    rows = [(1, text), (2, text[5000:9000]), (1, text)]  # the last repeats a row and is not earlier than itself
    batches = [pa.RecordBatch.from_arrays([pa.array([i]), pa.array([t])], ["doc", "text"]) for i, t in rows]
    out = list(repeats._anchors(100)(iter(batches)))
    gone = [(d, -1 - p, f) for b in out for f, d, p in zip(*(b.column(i).to_pylist() for i in (1, 2, 3)), strict=True) if p < 0]
    assert {d for d, _, _ in gone} == {2} and max(b - a for _, a, b in gone) > 3700
    assert len(out) > 5 and max(b.num_rows for b in out if b.column(3)[0].as_py() >= 0) <= 50


def test_batches_of_texts_are_bounded_by_bytes_where_the_pipeline_writes(spark, tmp_path, monkeypatch):
    import corpus_pipeline
    import pyarrow as pa

    docs = spark.range(0, 3000, 1, 1).selectExpr("id as doc_id", "repeat('abcdefgh ', 2000) as text")
    docs.write.parquet(f"{tmp_path}/documents.parquet")

    def sizes(_, df, __):
        def run(batches):
            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([b.num_rows])], ["n"])

        return df.select("text").mapInArrow(run, "n long")

    monkeypatch.setattr(corpus_pipeline, "STAGES", [("sizes", sizes), ("all", lambda _, df, __: df)])
    before = spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch")
    got = [r.n for r in corpus_pipeline.run(spark, str(tmp_path)).collect()]
    assert sum(got) == 3000 and max(got) <= 300  # 18,000 bytes a text
    assert spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch") == before


def test_first_weights_are_learnt_over_all_training_texts(spark, monkeypatch):
    """A text too long for the sample moves them as well."""
    from fragcost.llm import contextmix

    models = []
    monkeypatch.setattr(contextmix.Mixer, "refit", lambda self, sums, refit=contextmix.Mixer.refit: (models.append((self, sums)), refit(self, sums))[1])
    rng = np.random.default_rng(6)
    docs = [(i, " ".join(f"w{x}" for x in rng.geometric(0.1, 300))) for i in range(20)]
    docs.append((100, " ".join(f"w{x % 7}" for x in range(9000))))
    kept = [contextmix.score(spark.createDataFrame(d, "doc_id long, text string")).count() for d in (docs[:-1], docs)]
    tokens = [s[-2 * contextmix.BITS * contextmix.CELLS:] for _, s in models]
    assert kept == [20, 21] and len(models) == 2
    assert not np.allclose(models[0][0].first, models[1][0].first) and all(np.isfinite(t).all() for t in tokens)


def test_log_odds_without_the_own_count_come_from_tables():
    """One entry for each context and path down the class tree, so the pass over all training texts computes no logarithm a token."""
    from fragcost.llm import contextmix as C

    rng = np.random.default_rng(8)
    cls, ctx = rng.geometric(0.02, 3000) % C.WIDE, rng.geometric(0.05, (C.CONTEXTS, 3000)) % C.WIDE
    cells = [np.bincount(c << C.BITS | cls, minlength=C.WIDE * C.WIDE).reshape(C.WIDE, C.WIDE) for c in ctx]
    seen = C._Seen(C.Mixer._tree(cells[0].sum(0)[None]), [C.Mixer._tree(x) for x in cells])
    odds = lambda p: np.log(p / (1 - p))
    for depth in range(C.BITS):
        got_bit, got = seen.features(cls, ctx, depth)
        gate = seen.gate(cls, ctx, depth)
        for j in range(0, 3000, 97):
            under = [k >> (C.BITS - depth) == cls[j] >> (C.BITS - depth) for k in range(C.WIDE)]
            ones = np.array(under) & ((np.arange(C.WIDE) >> (C.BITS - 1 - depth)) & 1 == 1)
            bit = cls[j] >> (C.BITS - 1 - depth) & 1
            base = (cells[0].sum(0)[ones].sum() - bit + 0.5) / (cells[0].sum(0)[under].sum() - 1 + 1)
            n = [x[c[j]][under].sum() - 1 for x, c in zip(cells, ctx, strict=True)]
            want = [odds(base)] + [odds(np.clip((x[c[j]][ones].sum() - bit + 8 * base) / (k + 8), 1e-6, 1 - 1e-6)) for x, c, k in zip(cells, ctx, n, strict=True)]
            assert got_bit[j] == bit and np.allclose(got[:, j], [*want, 0.3], atol=1e-4) and gate[j] == (n[0] >= 16) + (n[0] >= 256)


def test_repeats_sort_few_heads_at_once(monkeypatch):
    """Frames of many buckets in one batch are worked on piece by piece, and one large bucket by ranks, not by copies of all heads; the spans are those of brute force."""
    import tracemalloc

    import pyarrow as pa

    from fragcost.llm import repeats

    rng = np.random.default_rng(5)
    texts = [rng.integers(97, 99, 40).astype(np.uint8).tobytes() + bytes([65 + i % 20]) * 90 + rng.integers(97, 99, 38).astype(np.uint8).tobytes() for i in range(3000)]

    def spans(buckets: list[int], some: list[bytes]) -> tuple[set, int]:
        batch = pa.RecordBatch.from_arrays([pa.array(buckets, pa.int64()), pa.array(range(len(some)), pa.int64()), pa.array([7] * len(some), pa.int64()), pa.array(some, pa.binary())], ["bucket", "doc", "lo", "bytes"])
        tracemalloc.start()
        got = {r for b in repeats._bucket_lpf(100)([batch]) for r in zip(*(c.to_pylist() for c in b.columns), strict=True)}
        most = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        return got, most

    many, most = spans(sorted(i % 20 for i in range(3000)), [t for _, t in sorted(enumerate(texts), key=lambda x: x[0] % 20)])
    assert most < 50e6
    one, most = spans([0] * 3000, texts)
    assert most < 60e6
    seen: set[bytes] = set()
    want = set()
    for d, t in enumerate(texts[:200]):
        hit = [j for j in range(len(t) - 99) if t[j: j + 100] in seen]
        seen |= {t[j: j + 100] for j in range(len(t) - 99)}
        if hit:  # all windows of a frame overlap, so that a frame has one run
            want.add((d, 7 + hit[0], 7 + hit[-1] + 100))
    assert want and {r for r in one if r[0] < 200} == want
    monkeypatch.setattr(repeats, "STARTS", 100)
    assert spans([0] * 3000, texts)[0] == one and spans(sorted(i % 20 for i in range(3000)), [t for _, t in sorted(enumerate(texts), key=lambda x: x[0] % 20)])[0] == many
