"""Queries without SQL against plain loops that gather everything in one place."""

import json
import math
import random
import zlib
from collections import Counter, defaultdict

import pytest

pytest.importorskip("fragcost.llm.queries")

import pyarrow as pa  # noqa: E402

from fragcost.llm import contextmix, quality, toolcalls  # noqa: E402

DOCS = "doc_id long, text string"


def _mixed_by_hand(texts, ids):
    """Log10 probability of each text, one bit at a time, with the fixed first weights and no first shifts."""
    bits, cells, far = contextmix.BITS, contextmix.CELLS, contextmix.FAR
    coded = []
    for t in texts:
        h, b = contextmix._tokens(pa.array([t or ""]))
        cls, ctx = contextmix._coded(h, b)
        coded.append((h.tolist(), cls.tolist(), [c.tolist() for c in ctx]))
    learnt = [zlib.crc32(str(i).encode()) % 5 != 1 for i in ids]
    words, classes = Counter(), Counter()
    nodes = [Counter() for _ in range(4)]  # counts at (context, depth, prefix); the last has no context
    for (h, cls, ctx), on in zip(coded, learnt, strict=True):
        for j, c in enumerate(cls) if on else ():
            words[h[j]] += 1
            classes[c] += 1
            for d in range(bits + 1):
                for i in range(3):
                    nodes[i][ctx[i][j], d, c >> (bits - d)] += 1
                nodes[3][0, d, c >> (bits - d)] += 1
    n = sum(words.values())
    rare = min(max(sum(v == 1 for v in words.values()) / n, 1e-6), 0.5)
    squash = lambda f: 1 / (1 + math.exp(-min(max(f, -14), 14)))
    stretch = lambda p: math.log(p / (1 - p))
    out = []
    for h, cls, ctx in coded:
        total, missed = 0.0, 0
        w = {(g, d): [0.1, 0.35, 0.25, 0.3, 0.0] for g in range(3) for d in range(bits)}
        shift = defaultdict(float)
        for start in range(0, len(h), contextmix.CHUNK):
            dw, ds = defaultdict(lambda: [0.0] * 5), defaultdict(float)
            for j in range(start, min(start + contextmix.CHUNK, len(h))):
                unk = (missed + 64 * rare) / (j + 64)
                if h[j] not in words:
                    total += math.log(unk)
                    missed += 1
                    continue
                total += math.log(1 - unk) + math.log(words[h[j]] / classes[cls[j]])
                for d in range(bits):
                    prefix, bit = cls[j] >> (bits - d), cls[j] >> (bits - 1 - d) & 1
                    base = (nodes[3][0, d + 1, prefix * 2 + 1] + 0.5) / (nodes[3][0, d, prefix] + 1)
                    x = [stretch(base)]
                    for i in range(3):
                        c = ctx[i][j]
                        x.append(stretch(min(max((nodes[i][c, d + 1, prefix * 2 + 1] + 8 * base) / (nodes[i][c, d, prefix] + 8), 1e-6), 1 - 1e-6)))
                    seen = nodes[0][ctx[0][j], d, prefix]
                    gate = (seen >= 16) + (seen >= 256)
                    x.append(0.3)
                    f = min(max(sum(a * b for a, b in zip(w[gate, d], x, strict=True)), -14), 14)
                    cell = round(min(max(f, -far), far)) + far
                    p = squash(f + shift[d, cell])
                    total += math.log(p if bit else 1 - p)
                    ds[d, cell] += 0.02 * (bit - p)
                    for k in range(5):
                        dw[gate, d][k] += 0.02 * (bit - p) * x[k]
            for key, v in dw.items():
                w[key] = [a + b for a, b in zip(w[key], v, strict=True)]
            for key, v in ds.items():
                shift[key] += v
        assert cells == 2 * far + 1
        out.append(total / math.log(10))
    return out


def test_mixed_scores(spark):
    rnd = random.Random(5)
    vocab = [f"w{int(rnd.paretovariate(0.7))}" for _ in range(400)]
    texts = [" ".join(rnd.choice(vocab) for _ in range(rnd.randint(0, 90))) for _ in range(40)] + [None, "", "only here", " ".join(vocab)]
    ids = list(range(len(texts)))
    got = {r.doc_id: r for r in contextmix.score(spark.createDataFrame(list(zip(ids, texts, strict=True)), DOCS), 2_000, sample=0).collect()}
    want = _mixed_by_hand(texts, ids)
    for i in ids:
        assert got[i].score == pytest.approx(want[i], rel=2e-4, abs=1e-4), i
        assert got[i].bits_per_byte == pytest.approx(-want[i] * math.log2(10) / max(len((texts[i] or "").encode()), 1), rel=2e-4, abs=1e-4)


def _logit(p):
    p = min(max(p, 1e-6), 1 - 1e-6)
    return math.log(p / (1 - p))


def _strength(sites):
    """Mean and pseudo-count of the prior over groups of probabilities, by moments."""
    n = sum(map(len, sites))
    mean = sum(map(sum, sites)) / n
    between = sum(sum(s) ** 2 / len(s) for s in sites)
    within = max((sum(p * p for s in sites for p in s) - between) / max(n - len(sites), 1), 1e-9)
    spread = max((between - n * mean * mean - (len(sites) - 1) * within) / max(n - sum(len(s) ** 2 for s in sites) / n, 1e-9), within / 1e4)
    return mean, within / spread


def test_posteriors_of_sites(spark, small):
    cols = ("doc_id", "text", "source", "lang")
    docs, labels = spark.read.parquet(f"{small}/documents.parquet").select(*cols), spark.read.parquet(f"{small}/labels.parquet")
    odd = [(90_000, None, "lonely", "xx"), (90_001, "", None, None), (90_002, "a b c", None, "en"), (None, "a b c", "src1", "en"), (90_002, "a b c", None, "en")]
    docs = docs.unionByName(spark.createDataFrame(odd, docs.schema))
    heads = quality.fit(docs, labels)
    rows = [tuple(r) for r in docs.collect()]
    own = []
    for r in rows:
        good, clean = (1 / (1 + math.exp(-min(max(float(h.log_odds(*quality.features(pa.array([r[1]], pa.string())))[0]), -30), 30))) for h in heads)
        own.append(min(max(good * clean, 1e-9), 1 - 1e-9))
    hosts, paths = defaultdict(list), defaultdict(list)
    for (_, _, h, s), p in zip(rows, own, strict=True):
        hosts[h].append(p)
        paths[h, s].append(p)
    prior, host_k = _strength(list(hosts.values()))
    _, path_k = _strength(list(paths.values()))
    want = []
    for (d, _, h, s), p in zip(rows, own, strict=True):
        host = (sum(hosts[h]) - p + host_k * prior) / (len(hosts[h]) - 1 + host_k)
        path = (sum(paths[h, s]) - p + path_k * host) / (len(paths[h, s]) - 1 + path_k)
        q = 1 / (1 + math.exp(-(math.log(p / (1 - p)) + _logit(path) - _logit(prior))))
        want.append((d is None, d or 0, math.log(p / (1 - p)), host, path, q))
    got = [(r.doc_id is None, r.doc_id or 0, r.evidence, r.host_posterior, r.path_posterior, r.quality, r.kept) for r in quality.quality_report(docs, labels).collect()]
    assert len(got) == len(want)
    key = lambda r: (*r[:2], round(r[2], 4), round(r[3], 6))
    for g, w in zip(sorted(got, key=key), sorted(want, key=key), strict=True):
        assert g[:6] == pytest.approx(w, rel=1e-5, abs=1e-7) and g[6] == (g[5] >= 0.5)


def _linked_by_hand(rows, schemas):
    calls, results, out = defaultdict(list), defaultdict(list), []
    for conv, turn, role, text in rows:
        for item, (kind, ident, payload, wrong, refs) in enumerate(toolcalls._events(role, turn, text or "", schemas)):
            (calls if kind == "call" else results)[conv, ident].append(((turn is not None, turn or 0, item, payload), turn, item, payload, wrong, refs))
    first = {k: min(v, key=lambda e: e[0]) for k, v in calls.items() if k[1] is not None}
    answer = {k: min(v, key=lambda e: e[0]) for k, v in results.items() if k[1] is not None}

    def level(key, above=()):
        """None in a circle or above one."""
        if key in above:
            return None
        under = [level((key[0], r), (*above, key)) for r in first[key][5] if (key[0], r) in first]
        return None if None in under else 1 + max(under, default=-1)

    def put(key, status, event, call, result, lost=()):
        errors = [*event[4], *(f"unknown reference {r}" for r in sorted(lost))]
        text = '{"call":%s,"id":%s,"result":%s}' % (call or "null", json.dumps(key[1]), result or "null")
        out.append((key[0], level(key) if key in first else 0, event[1], event[2], key[1], status, len(errors), tuple(errors), text))

    for key, event in first.items():
        lost = [r for r in event[5] if (key[0], r) not in first]
        put(key, "linked" if key in answer else "unanswered", event, event[3], answer[key][3] if key in answer else None, lost)
    for key, event in answer.items():
        if key not in first:
            put(key, "orphan", event, None, event[3])
    for side, is_call in ((calls, True), (results, False)):
        for key, events in side.items():
            for event in sorted(events, key=lambda e: e[0])[0 if key[1] is None else 1:]:
                put(key, "unnamed" if key[1] is None else "repeated", event, event[3] if is_call else None, None if is_call else event[3])
    return out


def test_links_of_the_table_and_of_random_chats(spark, small):
    rnd = random.Random(11)
    schemas = {"f": {"type": "object", "properties": {"x": {"type": ["integer", "object"], "minimum": 3}}, "additionalProperties": False}}
    rows = [(r.conv_id, r.turn, r.role, r.text) for r in spark.read.parquet(f"{small}/conversations.parquet").collect()]
    for conv in [None, *range(10**6, 10**6 + 25)]:
        names = [f"c{i}" for i in range(rnd.randint(1, 9))]
        for turn in range(rnd.randint(1, 9)):
            ident = lambda: rnd.choice([*names, None])
            if rnd.random() < 0.6:
                made = [{"id": ident(), "name": rnd.choice("fg"), "arguments": rnd.choice([{"x": rnd.randint(0, 9)}, {"x": {"$ref": rnd.choice([*names, "nobody"])}}, {"y": [{"$ref": rnd.choice(names)}]}, "{"])} for _ in range(rnd.randint(0, 4))]
                rows.append((conv, rnd.choice([turn, None]), "assistant", json.dumps({"tool_calls": made})))
            else:
                rows.append((conv, turn, "tool", json.dumps({"tool_call_id": ident(), "content": rnd.randint(0, 9)})))
    got = toolcalls.link_calls(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), schemas).collect()
    mine = [(r.conv_id, r.level, r.turn, r.item, r.call_id, r.status, r.n_errors, tuple(r.errors), r.json) for r in got]
    want = _linked_by_hand(rows, {"reply": toolcalls.REPLY} | schemas)
    assert {r[5] for r in want} == {"linked", "unanswered", "orphan", "repeated", "unnamed"} and any(r[1] is None for r in want) and max(r[1] or 0 for r in want) >= 2
    assert Counter(mine) == Counter(want)
