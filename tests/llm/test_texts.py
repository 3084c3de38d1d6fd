"""Text operators against brute force, with nulls, empty texts, long texts, ties, repeats, empty tables and extra columns."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import pytest

pytest.importorskip("fragcost.llm.queries")
_tokenizer_assets = pytest.importorskip("fragcost._tokenizer_assets")

from fragcost.llm import bpe, contextmix, curriculum, jaccard, packing, quality, repeats  # noqa: E402

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
VOCAB = _tokenizer_assets.path("word_bpe_49k.json")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def lower(t):
    return bytes(c + 32 if 65 <= c <= 90 else c for c in (t or "").encode())


@pytest.fixture(scope="module")
def rows(spark, small):
    got = [tuple(r) for r in spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars").collect()]
    rnd = random.Random(3)
    base = got[3][1].split()
    for i in range(40):
        w = list(base[:160])
        for _ in range(rnd.randint(0, 6)):
            w[rnd.randrange(len(w))] = f"zz{rnd.randrange(50)}"
        got.append((5000 + i, " ".join(w), "en", "src1", 0))
    long = "".join(rnd.choice("abcdefgh ") for _ in range(1_200_000))
    odd = [None, "", "a b", "A  b", "a" * 99, "a" * 450, "é" * 260, "x<|endoftext|>y Σας 日本", base[0], long + long[1000:1500], long[1_048_500:1_049_000]]
    return got + [(9000 + i, t, None if i % 2 else "en", None if i % 3 else "src2", None) for i, t in enumerate(odd)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    """With a column whose name clashes with those that the operators make."""
    from pyspark.sql import functions as F

    return spark.createDataFrame(rows, DOCS).withColumn("n", F.lit(1)).withColumn("spans", F.lit("x")).repartition(5)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def test_repeats(docs, rows, none):
    seen, want = set(), {}
    for d, t in sorted((r[0], r[1]) for r in rows):
        b = (t or "").encode()
        cov = bytearray(len(b))
        for p in range(len(b) - 99):
            k = b[p: p + 100]
            if k in seen:
                cov[p: p + 100] = b"\1" * 100
            else:
                seen.add(k)
        want[d] = len(b), sum(cov), sum(1 for i, c in enumerate(cov) if c and not (i and cov[i - 1])), hashlib.sha256(bytes(x for x, c in zip(b, cov, strict=True) if not c)).hexdigest()
    assert {r[0]: tuple(r[1:]) for r in repeats.repeat_digest(docs, 100).collect()} == want
    kept = {r.doc_id: r.text for r in repeats.remove_repeats(docs, 100).collect()}
    assert len(kept) == len(want) and kept[9000] is None and all(len((kept[d] or "").encode()) <= want[d][0] - want[d][1] for d in want)
    assert repeats.repeat_digest(none, 100).count() == 0


def test_lpf_of_one_text():
    t = b"abcabxabcab" + bytes(random.Random(1).choices(b"ab", k=60))
    best = lambda i: max((next((m for m in range(len(t) - i + 1) if t[j: j + m] != t[i: i + m] or j + m > len(t)), len(t) - i + 1) - 1 for j in range(i)), default=0)
    assert list(repeats.longest_previous_factor(t)) == [best(i) for i in range(len(t))]


def classes(rows, k, num, den):
    sets = {}
    for r in rows:
        w = WORD.findall(lower(r[1]))
        sets[r[0]] = frozenset(tuple(w[i: i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    where = {}
    for d, s in sets.items():
        for e, n in Counter(e for t in s for e in where.get(t, ())).items():
            if den * n >= num * (len(s) + len(sets[e]) - n):
                a, b = sorted((find(d), find(e)))
                root[b] = a
        for t in s:
            where.setdefault(t, []).append(d)
    return {d: (len(s), find(d)) for d, s in sets.items()}


@pytest.mark.parametrize("k,num,bits", [(4, 85, None), (5, 80, 14)])
def test_jaccard(docs, rows, none, k, num, bits):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.jaccard_classes(docs, k, num, 100, bits).collect()}
    assert got == classes(rows, k, num, 100)
    if bits is None:
        kept = jaccard.keep_first(docs, k=k, num=num, den=100)
        assert sorted(r.doc_id for r in kept.collect()) == sorted({c for _, c in got.values()}) and kept.columns == docs.columns
        assert jaccard.jaccard_classes(none, k, num, 100).count() == 0


def test_token_counts_and_packing(docs, rows, none):
    from tokenizers import Tokenizer

    tool = Tokenizer.from_file(VOCAB)
    ids = {r[0]: tool.encode(r[1] or "", add_special_tokens=False).ids for r in rows}
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in bpe.token_counts(docs, VOCAB).collect()}
    assert got == {r[0]: (len((r[1] or "").encode()), len(ids[r[0]]), len(ids[r[0]]) > 2048) for r in rows}
    pieces = packing.pack(docs, VOCAB).collect()
    back, held = {}, {}
    for p in sorted(pieces, key=lambda p: (p.doc_id, p.piece)):
        have = back.setdefault(p.doc_id, 0)
        assert p.start == have
        part = [*ids[p.doc_id], 0][have: have + p.length]
        assert p.ids_crc32 == zlib.crc32(b"".join(x.to_bytes(4, "little") for x in part)) and len(part) == p.length
        back[p.doc_id] += p.length
        held.setdefault(p.sequence_id, []).append((p.offset, p.length))
    assert back == {d: len(x) + 1 for d, x in ids.items()}
    for v in held.values():
        at = 0
        for off, n in sorted(v):
            assert off == at
            at += n
        assert at <= 2048
    least = -(-sum(back.values()) // 2048)
    assert len(held) <= least * 1.01 + 1
    assert packing.pack(none, VOCAB).count() == 0 and bpe.token_counts(none, VOCAB).count() == 0


def test_swap_search_never_adds_a_sequence():
    rnd = random.Random(5)
    for lo, hi, n in ((600, 1300, 3000), (200, 1100, 500), (1, 2048, 5000)):
        hist = Counter(rnd.randint(lo, hi) for _ in range(n))
        first = packing.best_fit(hist, 2048)
        better = packing.swap_search(first, 2048)
        back = Counter()
        for p, m in better.items():
            assert sum(p) <= 2048
            for x in p:
                back[x] += m
        assert back == hist and sum(better.values()) <= sum(first.values())


def test_mixture(docs, rows, none):
    plan = curriculum.mix_plan(docs).collect()
    size = {r[0]: len(WORD.findall((r[1] or "").encode())) for r in rows}
    source = {r[0]: r[3] for r in rows}
    total = Counter()
    for d, n in size.items():
        total[source[d]] += n
    order = sorted(total, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    full, target = set(), {}
    while True:
        rest = sum(total.values()) - sum(3 * total[s] for s in full)
        free = sum(weight[s] for s in order if s not in full)
        target = {s: 3 * total[s] if s in full else rest * weight[s] / free for s in order}
        over = {s for s in order if target[s] > 3 * total[s]}
        if not over:
            break
        full |= over
    taken = Counter()
    for r in plan:
        assert (r.size, r.source_size) == (size[r.doc_id], total[r.source]) and r.target == pytest.approx(target[r.source]) and r.taken <= 3 * r.size
        assert len(r.positions) == r.copies and list(r.positions) == sorted(r.positions) and all(0 <= x <= 1 for x in r.positions)
        taken[r.source] += r.taken
    for s in order:
        assert abs(taken[s] - target[s]) <= max(n for d, n in size.items() if source[d] == s)
    assert sorted(map(str, plan)) == sorted(map(str, curriculum.mix_plan(docs.repartition(3)).collect()))
    mixed = curriculum.training_order(docs)
    assert mixed.columns == docs.columns and Counter(r.doc_id for r in mixed.collect()) == Counter({r.doc_id: r.copies for r in plan if r.copies})
    assert curriculum.mix_plan(none).count() == 0 and curriculum.training_order(none).count() == 0


def test_context_mixing(docs, rows, none):
    tokens = {r[0]: [*WORD.findall(lower(r[1])), b" "] for r in rows}
    held = {d: zlib.crc32(str(d).encode()) % 5 == 1 for d in tokens}
    c = Counter(w for d, t in tokens.items() if not held[d] for w in t)
    n, v = sum(c.values()), len(c)
    got = {r.doc_id: r for r in contextmix.score(docs, 300_000).collect()}
    assert set(got) == set(tokens)
    for d, t in tokens.items():
        r = got[d]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[d], len(t), sum(w in c for w in t), n)
        assert r.base_score == pytest.approx(sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t), rel=1e-9)
        assert math.isfinite(r.score) and r.score < 0
    out = [d for d in tokens if held[d] and len(tokens[d]) > 20]
    assert sum(got[d].score for d in out) > sum(got[d].base_score for d in out)
    assert contextmix.score(none).count() == 0


def test_quality(spark, docs, none):
    d, lab = "/root/testdata/sf0.01", spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    all_ = spark.read.parquet(f"{d}/documents.parquet")
    seen = lab.where("doc_id % 2 = 0")
    r = quality.quality_report(all_, seen).join(lab.where("doc_id % 2 = 1").withColumnRenamed("quality", "q"), "doc_id").collect()
    right = sum(x.kept == bool(x.q and not x.toxic) for x in r)
    assert right / len(r) > 0.85
    assert sum(x.kept for x in r if x.q and not x.toxic) / sum(1 for x in r if x.q and not x.toxic) > 0.95
    assert quality.quality_report(docs, lab).count() == docs.count() and quality.quality_report(none, lab).count() == 0
    assert quality.keep_good(docs, lab.limit(0)).columns == docs.columns


def test_pipeline(spark, small):
    import corpus_pipeline as c

    docs = spark.read.parquet(f"{small}/documents.parquet")
    for name, stage in c.STAGES[:-1]:
        out = stage(spark, docs, small)
        assert out.columns == docs.columns, name
    assert c.run(spark, small).count() > 0
