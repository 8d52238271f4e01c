"""The ten operators against their SQL, brute force, exact round trips and planted cases."""

import math
import random
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from spanindex.llm import catalog, decontaminate, licenses, linededup, nearjoin, packing, pii, quality, repeats, shards, tokencounts, topk
from spanindex.llm.store import Workspace, table

SMALL = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", list(catalog.oracle_sql()))
def test_sql(name, same):
    same(catalog.queries()[name], catalog.oracle_sql()[name])


def test_ten_queries():
    assert sorted(int(n[2:].split("_")[0]) for n in catalog.queries()) == list(range(1, 11))


# 1


def test_banded_distance():
    rng = random.Random(1)
    left, right = [], []
    for _ in range(1500):
        a = bytes(rng.choice(b"abc") for _ in range(rng.randint(0, 40)))
        b = bytearray(a)
        for _ in range(rng.randint(0, 5)):
            p, kind = rng.randint(0, len(b)), rng.random()
            if kind < 0.33:
                b.insert(p, rng.choice(b"abc"))
            elif b and kind < 0.66:
                del b[min(p, len(b) - 1)]
            elif b:
                b[min(p, len(b) - 1)] = rng.choice(b"abc")
        left.append(a)
        right.append(bytes(b))
    for t in (1, 2, 3):
        want = [min(t + 1, linededup._plain_distance(a, b)) for a, b in zip(left, right)]
        assert linededup.banded_distance(left, right, t).tolist() == want


def brute_repeats(docs, threshold=2, min_exact=10, min_near=20):
    """{(doc, line): reason} by comparing all lines with all."""
    places = defaultdict(set)
    for d, text in docs:
        for i, line in enumerate(text.split("\n"), 1):
            line = line.strip(" \t\r\f\v").encode()
            if len(line) >= min_exact:
                places[line].add((d, i))
    order = sorted(places, key=lambda x: min(places[x]))
    gone = {}
    bags = {x: np.bincount(np.frombuffer(x, np.uint8), minlength=256) for x in order}
    for j, y in enumerate(order):
        near = False
        if len(y) >= min_near:
            for x in order[:j]:
                if len(x) >= min_near and abs(len(x) - len(y)) <= threshold and np.abs(bags[x] - bags[y]).sum() <= 2 * threshold and linededup._plain_distance(x, y) <= threshold:
                    near = True
                    break
        first = min(places[y])
        for p in places[y]:
            if near:
                gone[p] = "near"
            elif p != first:
                gone[p] = "exact"
    return gone


def test_near_lines(spark):
    rng = random.Random(2)
    base = ["".join(rng.choice("abcdeé ") for _ in range(rng.randint(19, 60))) for _ in range(30)]
    docs = []
    for d in range(60):
        lines = []
        for _ in range(4):
            s = list(rng.choice(base))
            for _ in range(rng.choice([0, 0, 1, 2, 3])):
                s[rng.randrange(len(s))] = rng.choice("abcdexyz")
            lines.append("".join(s))
        docs.append((d, "\n".join(lines)))
    for exact, close in ((10, 20), (1, 16)):
        got = {(r["doc_id"], r["line_no"]): r["reason"] for r in linededup.repeats(spark.createDataFrame(docs, "doc_id bigint, text string"), min_exact=exact, min_near=close).collect()}
        want = brute_repeats(docs, min_exact=exact, min_near=close)
        assert got == want and "near" in want.values() and "exact" in want.values()


def test_lines_that_share_a_hash_are_told_apart():
    packer = shards.Packer(1, linededup.LINE)
    h1 = np.array([5, 5, 5, 5, 9], dtype=np.uint64)
    rows = [*packer.add(h1, h1, np.array([1, 2, 1, 2, 2], dtype=np.uint64), np.array([3, 1, 1, 4, 1]), np.array([1, 2, 7, 1, 9])), *packer.flush()]
    (got,) = linededup._first_of_each(iter(rows))
    assert sorted(zip(*(got[c].to_pylist() for c in ("id", "id2", "doc_id", "line_no", "first_doc", "first_line")), strict=True)) == [(5, 1, 1, 7, 1, 7), (5, 1, 3, 1, 1, 7), (5, 2, 1, 2, 1, 2), (5, 2, 4, 1, 1, 2), (9, 2, 1, 9, 1, 9)]


# 2


def brute_maximal(docs, least):
    tokens = {d: t.split() for d, t in docs}
    found = defaultdict(list)
    for d, t in tokens.items():
        for i in range(len(t)):
            for j in range(i + least, len(t) + 1):
                found[tuple(t[i:j])].append((d, i))
    out = {}
    for s, at in found.items():
        left = {tokens[d][i - 1] if i else ("start", d, i) for d, i in at}
        right = {tokens[d][i + len(s)] if i + len(s) < len(tokens[d]) else ("end", d) for d, i in at}
        if len(at) > 1 and len(left) > 1 and len(right) > 1:
            out[(*min(at), len(s))] = set(at)
    return out


def test_maximal_repeats(spark):
    rng = random.Random(5)
    base = [[rng.choice("abcd") for _ in range(30)] for _ in range(4)]
    docs = []
    for d in range(25):
        t = []
        for _ in range(3):
            b = list(rng.choice(base))
            if rng.random() < 0.6:
                b[rng.randrange(30)] = rng.choice("abcdxyz")
            t += b[rng.randrange(10) :]
        docs.append((d, " ".join(t)))
    docs += [(77, "q " * 25), (78, docs[0][1]), (79, docs[0][1])]
    ws = Workspace(spark, "test")
    found = ws.save(repeats.maximal_repeats(spark.createDataFrame(docs, "doc_id bigint, text string"), 8), "found")
    got = defaultdict(set)
    for r in repeats.occurrences(found).collect():
        got[(r["family"], r["place"], r["n_tokens"])].add((r["doc_id"], r["start"]))
    want = brute_maximal(docs, 8)
    lists = {(*min(v), k[2]): v for k, v in got.items()}
    assert lists == want and len(lists) == len(got)
    tree = repeats.groups(found).collect()
    assert {(*min(got[r["family"], r["place"], r["n_tokens"]]), r["n_tokens"]): r["n_occurrences"] for r in tree} == {k: len(v) for k, v in want.items()}
    around = {k: max((n for (d, i, n), v in want.items() if n < k[2] and v > want[k]), default=None) for k in want}
    assert {(*min(got[r["family"], r["place"], r["n_tokens"]]), r["n_tokens"]): r["parent_tokens"] for r in tree} == around
    # the rows themselves: every occurrence once, with the longest repeat there
    longest = defaultdict(lambda: (0, 0))
    for (_, _, n), v in want.items():
        for at in v:
            longest[at] = max(longest[at], (n, len(v)))
    rows = found.collect()
    assert {(r["doc_id"], r["start"]): (r["n_tokens"], r["n_occurrences"]) for r in rows} == longest and len(rows) == len(longest)
    assert len({(r["family"], r["place"]) for r in rows}) == len(rows)


# 3


def test_decontamination_modes(spark):
    bench = spark.createDataFrame([(1, "One two three four five six seven eight nine"), (2, "short item"), (3, None)], "item_id bigint, text string")
    docs = spark.createDataFrame([(1, "x ONE, two three four five six seven eight nine y"), (2, "one two three four"), (3, "a Short, item!"), (4, "clean")], "doc_id bigint, text string")
    assert sorted(r[0] for r in decontaminate.clean(docs, bench).select("doc_id").collect()) == [2, 4]
    cut = {r["doc_id"]: r["text"] for r in decontaminate.clean(docs, bench, mode="spans").collect()}
    assert cut[1].split() == ["x", "y"] and cut[3].split() == ["a", "!"] and cut[4] == "clean"
    key = lambda df: sorted((r["doc_id"], r["n_tokens"], len(r["hits"])) for r in df.collect())
    assert key(decontaminate.find_hits(docs, bench)) == key(decontaminate.find_hits(docs, bench, max_broadcast_grams=0))
    assert sorted(r[0] for r in decontaminate.clean(docs, bench, max_broadcast_ids=0).select("doc_id").collect()) == [2, 4]


# 4


def test_token_counts_are_the_encoders(spark):
    rng = random.Random(3)
    pieces = ["a", "é", " ", "\n", "\t", ".", "'s", "1", "ß", "漢", "  ", "\r\n", " ", "😀", "x y"]
    texts = ["".join(rng.choice(pieces) for _ in range(rng.randint(0, 30))) for _ in range(2000)]
    texts += [r["text"] for r in table(spark, SMALL, "documents").select("text").collect()]
    got = tokencounts.count_batch(pa.array(texts), tokencounts.VOCABULARIES, tokencounts.FOLDER, {})
    for j, name in enumerate(tokencounts.VOCABULARIES):
        assert got[:, j].tolist() == [len(tokencounts.encoder(name).encode_ordinary(t)) for t in texts]


def test_rollup(spark):
    docs = spark.createDataFrame([(1, "a b c", "en", "s"), (2, "a b c", "en", "s"), (3, " d e ", "fr", None), (4, None, "fr", "s")], "doc_id bigint, text string, lang string, source string")
    rollup = tokencounts.Rollup(spark, Workspace(spark, "rollup").base)
    tokencounts.maintain(docs, rollup)
    want = {("s", "en", v): (1, len(tokencounts.encoder(v).encode_ordinary("a b c"))) for v in tokencounts.VOCABULARIES}
    want |= {(None, "fr", v): (1, len(tokencounts.encoder(v).encode_ordinary("d e"))) for v in tokencounts.VOCABULARIES}
    totals = lambda: {(r[0], r[1], r[2]): (r[3], r[4]) for r in rollup.totals().collect()}
    assert totals() == want
    tokencounts.maintain(docs, rollup)  # the same batches again
    assert totals() == want and rollup.committed() == ["delete", "insert", "revise"]
    rollup.fold()
    assert totals() == want and rollup.apply("insert", spark.createDataFrame([], rollup.SCHEMA)) is False


def test_folds_keep_everything(spark, monkeypatch):
    rollup = tokencounts.Rollup(spark, Workspace(spark, "folds").base)
    row = lambda n: spark.createDataFrame([("s", "en", "v", 1, n)], rollup.SCHEMA)
    total = lambda: [tuple(r) for r in rollup.totals().collect()]
    long = "batch-" + "x" * 100
    want, ids = 0, []
    for turn in range(4):  # ids that agree in their first hundred characters
        for i in range(2):
            ids.append(f"{long}-{turn}-{i}")
            assert rollup.apply(ids[-1], row(turn + 5)) is True
            want += turn + 5
        rollup.fold()
        assert total() == [("s", "en", "v", len(ids), want)] and rollup.committed() == sorted(ids)
        assert rollup.apply(ids[0], row(99)) is False
    with pytest.raises(ValueError):
        rollup.apply("y" * 300, row(1))

    # stops before and after the one rename that publishes a fold
    def broken(*_):
        raise RuntimeError("stopped")

    rollup.apply("late", row(7))
    for step in ("_publish", "_sweep"):
        with monkeypatch.context() as m:
            m.setattr(tokencounts.Rollup, step, broken)
            with pytest.raises(RuntimeError):
                rollup.fold()
        assert total() == [("s", "en", "v", len(ids) + 1, want + 7)] and "late" in rollup.committed() and rollup.apply("late", row(7)) is False
    rollup.fold()
    assert total() == [("s", "en", "v", len(ids) + 1, want + 7)] and rollup._names("batches") == []


# 5


def test_sketches_rule_out_no_pair():
    rng = np.random.default_rng(4)
    sets = []
    for size in [1, 2, 3, 30, 200, 700, 1500] * 6:
        near = sets[rng.integers(len(sets))] if sets and rng.random() < 0.6 else np.zeros(0, np.uint64)
        keep = near[rng.random(len(near)) < 0.9]
        sets.append(np.unique(np.r_[keep, rng.integers(1, 1 << 60, max(1, size - len(keep)), dtype=np.uint64)]))
    sizes = np.array([len(x) for x in sets])
    loads = [int(n).to_bytes(8, "big") + b for n, b in zip(sizes, nearjoin.sketches(np.concatenate(sets), sizes), strict=True)]
    ids = list(range(100, 100 + len(sets)))
    a, b = (np.array(c) + 100 for c in zip(*[(i, j) for i in range(len(sets)) for j in range(i + 1, len(sets))], strict=True))
    for percent in (50, 70):
        got = {p for r in nearjoin._sketch_check(percent)(ids, loads, a, b) for p in zip(r["a"].to_pylist(), r["b"].to_pylist(), strict=True)}
        similar = {(x, y) for x, y in zip(a.tolist(), b.tolist(), strict=True) for s in [len(np.intersect1d(sets[x - 100], sets[y - 100]))] if 100 * s >= percent * (sizes[x - 100] + sizes[y - 100] - s)}
        assert similar and similar <= got and len(got) < len(a) // 2


def test_packed_shuffle_is_a_round_trip():
    rng = np.random.default_rng(6)
    kinds = {"h": "u4", "doc": "i8", "size": "i4", "flag": "u1"}
    packer, rows = shards.Packer(5, kinds, flush=700), []
    sent = []
    for _ in range(6):
        h = rng.integers(0, 1 << 63, 300, dtype=np.uint64) * np.uint64(2)
        cols = h & np.uint64(0xFFFFFFFF), rng.integers(-(1 << 62), 1 << 62, 300), rng.integers(0, 1 << 30, 300), rng.integers(0, 2, 300)
        sent.append(np.stack([c.astype(np.int64) for c in cols]))
        rows += packer.add(h, *cols)
    rows += packer.flush()
    got = shards.unpack(iter(rows), kinds)
    order = lambda x: x[:, np.lexsort(x)]
    assert (order(np.stack([got[k].astype(np.int64) for k in kinds])) == order(np.concatenate(sent, axis=1))).all()


def test_similar_pairs_in_small_blocks(spark, monkeypatch):
    docs = table(spark, SMALL, "documents").select("doc_id", "text")
    want = sorted(map(tuple, nearjoin.join(docs).collect()))
    monkeypatch.setattr(nearjoin, "BLOCK_DOCS", 1)
    monkeypatch.setattr(nearjoin, "MAX_BROADCAST_IDS", 0)
    assert sorted(map(tuple, nearjoin.join(docs).collect())) == want


# 6


def brute_model(texts, order=5):
    """Log probability of a byte after its context, by dictionaries."""
    top = Counter()
    for t in texts:
        b = b"\n" * (order - 1) + t.encode()
        top.update(b[i : i + order] for i in range(len(b) - order + 1))
    tables = {order: top}
    for k in range(order - 1, 0, -1):
        tables[k] = Counter(g[1:] for g in tables[k + 1])
    info = {}
    for k, t in tables.items():
        n = [sum(c == i for c in t.values()) for i in (1, 2, 3, 4)]
        if min(n) > 0:
            y = n[0] / (n[0] + 2 * n[1])
            d = [min(max(v, 0.0), i) for i, v in enumerate((1 - 2 * y * n[1] / n[0], 2 - 3 * y * n[2] / n[1], 3 - 4 * y * n[3] / n[2]), 1)]
        else:
            d = [0.5, 1.0, 1.5]
        total, left = Counter(), defaultdict(float)
        for g, c in t.items():
            total[g[:-1]] += c
            left[g[:-1]] += min(d[min(c, 3) - 1], c)
        info[k] = (d, total, left)

    def p(g):
        if not g:
            return 1 / 256
        d, total, left = info[len(g)]
        rest = p(g[1:])
        if g[:-1] not in total:
            return rest
        c = tables[len(g)].get(g, 0)
        own = (c - min(d[min(c, 3) - 1], c)) / total[g[:-1]] if c else 0.0
        return own + max(left[g[:-1]] / total[g[:-1]], 1e-12) * rest

    def nll(t):
        b = b"\n" * (order - 1) + t.encode()
        return -sum(math.log(p(b[i : i + order])) for i in range(len(b) - order + 1)) / len(t.encode())

    return nll


def test_language_model(spark):
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcd") for _ in range(rng.randint(1, 4)))
    texts = [" ".join(word() for _ in range(40)) for _ in range(30)]
    ws = Workspace(spark, "model")
    model = quality.of_fold(quality.train(spark.createDataFrame([(1 + i % 2, t) for i, t in enumerate(texts)], "fold int, text string"), ws), 0)
    asked = ["abc abd", "zzz", "a" * 50, texts[0], "é\n", ""]
    docs = spark.createDataFrame(list(enumerate(asked)), "doc_id int, text string")
    nll = brute_model(texts)
    want = [nll(t) if t else None for t in asked]
    for limit in (10**9, 0):
        got = {r["doc_id"]: r["_nll"] for r in quality.scores(docs, model, max_broadcast_grams=limit).collect()}
        for i, w in enumerate(want):
            assert (got[i] is None and w is None) or got[i] == pytest.approx(w, rel=1e-9), (i, limit)


def test_quality_separates_held_out_labels(spark):
    d = "/root/testdata/sf0.01"
    docs, labels = table(spark, d, "documents"), table(spark, d, "labels")
    train = labels.where("doc_id % 2 = 0")
    kept = quality.judge(docs.select("doc_id", "lang", "text"), train).join(labels.where("doc_id % 2 = 1"), "doc_id").groupBy("quality").agg(F.avg(F.col("_keep").cast("double")).alias("kept"))
    share = {r["quality"]: r["kept"] for r in kept.collect()}
    assert share[1] > 0.95 and share[0] < 0.15


# 7


def test_planted_private_data(spark):
    rng = random.Random(7)
    digits = lambda n: "".join(rng.choice("123456789") for _ in range(n))
    planted = []
    for i in range(200):
        kind, s = rng.choice(
            [("email", f"u{i}@mail.example.com"), ("ip", f"{rng.randint(1, 223)}.{rng.randint(10, 255)}.{rng.randint(10, 255)}.{rng.randint(10, 255)}"), ("phone", f"+1 ({digits(3)}) 555-{digits(4)}"), ("card", digits(16)), ("secret", f'token = "{rng.randrange(16**40):040x}"')]
        )
        before = "some words " * rng.randint(1, 5)
        planted.append((i, before + s + " more words.", kind, len(before), s))
    clean = [(1000 + i, rng.choice(["In section 4.0 of 12 pages", "no digits here", "version 2.1, year 1999", "count 17"])) for i in range(200)]
    docs = spark.createDataFrame([p[:2] for p in planted] + clean, "doc_id bigint, text string")
    got = {(r["doc_id"], r["kind"], r["start"], r["span"]) for r in pii.find(docs).collect()}
    assert got == {(i, kind, at, s) for i, _, kind, at, s in planted}


def brute_votes(rows, rounds=200):
    """Posterior of each candidate's ballot, one candidate at a time; rows are lists of votes 0, 1, 2."""
    post = [(r.count(2) + 1) / (r.count(1) + r.count(2) + 2) for r in rows]
    for _ in range(rounds):
        prior = min(max(sum(post) / len(post), 0.01), 0.99)
        right = []
        for i in range(len(rows[0])):
            cast = [(r[i], p) for r, p in zip(rows, post, strict=True) if r[i]]
            right.append(((8 + sum(1 - p for v, p in cast if v == 1)) / (10 + sum(1 - p for _, p in cast)), (8 + sum(p for v, p in cast if v == 2)) / (10 + sum(p for _, p in cast))))
        fresh = []
        for r in rows:
            yes, no = prior, 1 - prior
            for v, (is_no, is_yes) in zip(r, right, strict=True):
                yes *= {0: 1, 1: 1 - is_yes, 2: is_yes}[v]
                no *= {0: 1, 1: is_no, 2: 1 - is_no}[v]
            fresh.append(yes / (yes + no))
        done = max(abs(a - b) for a, b in zip(fresh, post, strict=True)) < 1e-9
        post = fresh
        if done:
            break
    return post, right


def ballots(code):
    return [code // 3 ** (len(pii.LABELERS) - 1 - i) % 3 for i in range(len(pii.LABELERS))]


def test_reliabilities_are_brute_force():
    rng = random.Random(17)
    truth = [rng.random() < 0.4 for _ in range(800)]
    skill = [0.95, 0.85, 0.7, 0.6, 0.9]
    rows = [[0 if rng.random() < 0.2 else (2 if (rng.random() < a) == t else 1) for a in skill] for t in truth]
    codes = [sum(v * 3 ** (len(r) - 1 - i) for i, v in enumerate(r)) for r in rows]
    kinds = Counter(codes)
    code = np.array(sorted(kinds))
    post, rates, prior = pii.reliabilities(code, np.array([float(kinds[c]) for c in code]))
    want, right = brute_votes(rows)
    at = {c: i for i, c in enumerate(code.tolist())}
    assert max(abs(post[at[c]] - p) for c, p in zip(codes, want, strict=True)) < 1e-6
    assert np.abs(rates - np.array(right)).max() < 1e-6
    assert all(abs((rates[i].mean()) - a) < 0.08 for i, a in enumerate(skill)) and abs(prior - 0.4) < 0.06
    assert np.mean([(post[at[c]] > 0.5) == t for c, t in zip(codes, truth, strict=True)]) > 0.93


def test_span_classifier_is_the_optimum():
    rng = np.random.default_rng(8)
    code = np.unique(rng.integers(0, np.prod(pii.FEATURES), 60))
    total = rng.integers(1, 200, len(code)).astype(float)
    positive = total * rng.random(len(code))
    w = pii.fit(code, positive, total)
    x = pii._one_hot(code)
    assert (x.sum(axis=1) == len(pii.FEATURES) + 1).all()

    def loss(v):
        z = x @ v
        return float(((total / total.sum()) * (np.logaddexp(0, z) - positive / total * z)).sum() + 1e-2 / len(code) * (v @ v) / 2)

    best = loss(w)
    for scale in (1e-3, 1e-1, 1.0):
        assert all(loss(w + scale * rng.normal(size=len(w))) >= best - 1e-9 for _ in range(100))


def test_private_data_is_brute_force(spark):
    """Every span of the whole table, with plain Python in the place of Spark and of pattern counts."""
    docs = table(spark, SMALL, "documents").select("doc_id", "text").collect()
    found = []
    for d, text in docs:
        for m in pii.SCOUT.finditer(text or ""):
            found.append((d, m.lastgroup, m.start(), m.end(), m.group(), ballots(pii.votes(m.lastgroup, m.group(), text[max(0, m.start() - 40) : m.start()])), pii.features(m.lastgroup, m.group())))
    post, _ = brute_votes([f[5] for f in found])
    kinds = sorted({f[6] for f in found})
    total = np.array([float(sum(f[6] == k for f in found)) for k in kinds])
    positive = np.array([sum(p for f, p in zip(found, post, strict=True) if f[6] == k) for k in kinds])
    w = pii.fit(np.array(kinds), positive, total)
    chance = dict(zip(kinds, (1 / (1 + np.exp(-(pii._one_hot(np.array(kinds)) @ w)))).tolist(), strict=True))
    want = {f[:5]: chance[f[6]] for f in found if chance[f[6]] >= 0.5}
    got = {tuple(r)[:5]: r["probability"] for r in pii.find(table(spark, SMALL, "documents")).collect()}
    assert got.keys() == want.keys() and want and max(abs(got[k] - want[k]) for k in want) < 1e-3


# 8


def test_licences_at_every_width():
    """Wrapping moves words to line starts; no licence word may be taken for a copyright line."""
    import textwrap

    for name, text in licenses.KNOWN:
        want = licenses.canonical(text)
        for width in range(20, 130):
            body = textwrap.fill(text, width, break_on_hyphens=False, break_long_words=False)
            assert licenses.canonical(body) == want, (name, width)
            assert licenses.canonical(f"Copyright (c) 2011-2020 Jane Doe\n# © Jane\n(c) 1999 X. All rights reserved.\n\n{body}") == want, (name, width)
    for line in ("copyright holders be liable", "copyright notice", "(c) under patent claims", "copyrighted by the owner"):
        assert licenses.canonical(line)
    for line in ("Copyright 2020", "copyright (c) <year> <owner>", " * Copyright by Jane Doe", "© Jane", "(C) 2001 Jane"):
        assert licenses.canonical(line) == "", line


def test_whole_licences_in_spark(spark):
    import textwrap

    docs = [(i, f"Copyright (c) 2020 Jane\n\n{textwrap.fill(t, 66 + i % 5)}") for i, (_, t) in enumerate(licenses.KNOWN)]
    docs += [(1000 + i, t[: len(t) // 2]) for i, (_, t) in enumerate(licenses.KNOWN) if len(t) > 300]
    got = defaultdict(set)
    for r in licenses.scan(spark.createDataFrame(docs, "doc_id bigint, text string")).where("unit = 'document'").collect():
        got[r["doc_id"]].add(r["licence"])
    assert got == {i: {n} for i, (n, _) in enumerate(licenses.KNOWN)}
    assert len({n for n, _ in licenses.registry()}) == len(licenses.registry()) and len(licenses.DIGESTS) > 20


# 9


def test_blocks_are_skipped():
    """Blocks whose stored maxima can't reach the k-th best score are not scored, nor decoded; the answers are those of scoring all."""
    rng = np.random.default_rng(12)
    n_terms, rows, everything = 40, [], []
    for b in range(128):
        ids, entries = np.arange(b * 8, b * 8 + 8), []
        for d in ids:
            terms = np.sort(rng.choice(n_terms, 6, replace=False))
            entries.append((terms, rng.integers(1, 100 if b % 16 == 0 else 12, 6)))
            everything.append((int(d), dict(zip(terms.tolist(), entries[-1][1].tolist(), strict=True))))
        terms, impacts = (np.concatenate([e[i] for e in entries]).astype("i4") for i in (0, 1))
        tops = np.unique(terms)
        values = {"docs": ids.astype("i8"), "cuts": (np.arange(9) * 6).astype("i4"), "terms": terms, "impacts": impacts, "top_terms": tops.astype("i4"), "top_impacts": np.array([impacts[terms == t].max() for t in tops]).astype("i4")}
        rows.append({k: pa.scalar(v.tobytes(), pa.binary()) for k, v in values.items()})
    queries = [(i, {int(t): int(rng.integers(1, 3)) for t in rng.choice(n_terms, 4, replace=False)}) for i in range(20)]
    task = topk._Task(topk.sparse_weights(queries, np.arange(n_terms)) | {"floors": np.zeros(len(queries))}, 5)
    task.take(rows, False)
    for q, (_, terms) in enumerate(queries):
        scores = sorted(((sum(n * w.get(t, 0) for t, n in terms.items()), -d) for d, w in everything), reverse=True)[:5]
        assert sorted(((s, -d) for d, s in task.best[q].items()), reverse=True) == scores
    assert task.offered == 128 * 20 and 0 < task.scored < task.offered // 3


def test_search_in_groups(spark):
    docs, bench = table(spark, SMALL, "documents"), table(spark, SMALL, "benchmark")
    want = sorted(map(tuple, topk.search(docs, bench).collect()))
    assert sorted(map(tuple, topk.search(docs, bench, group_terms=300).collect())) == want


# 10


def test_bucket_boundaries_are_optimal():
    rng = random.Random(10)

    def best(rows, k):
        rows = sorted(rows)
        cost = lambda i, j: sum(n * (rows[j - 1][0] - length) for length, n in rows[i:j])
        dp = [0] + [math.inf] * len(rows)
        for _ in range(k):
            dp = [0] + [min(dp[i] + cost(i, j) for i in range(j)) for j in range(1, len(rows) + 1)]
        return dp[-1]

    for _ in range(200):
        rows = [(length, rng.randint(1, 9)) for length in rng.sample(range(1, 60), rng.randint(1, 12))]
        k = rng.randint(1, 6)
        bounds = packing.boundaries(rows, k)
        assert len(bounds) <= k and bounds[-1] == max(r[0] for r in rows)
        assert packing.padding(rows, bounds) == best(rows, k)


def test_ranges_hold_for_any_ids(spark, monkeypatch):
    """Hashed, negative and missing ids: batches fill up all the same, in the order of ids, and no range grows with the table."""
    monkeypatch.setattr(packing, "RANGE_ROWS", 50)
    ids = spark.range(2000).select(F.when(F.col("id") % 5 > 0, F.xxhash64("id")).alias("doc_id"), F.expr("repeat('w ', cast(1 + id % 7 as int))").alias("text"))
    rows = packing.pack(ids, buckets=3, token_budget=70).collect()
    by = defaultdict(list)
    for r in rows:
        by[r["bucket"]].append((r["batch_id"], r["slot"], r["doc_id"], r["n_tokens"]))
    assert len(rows) == 2000 and sum(r["doc_id"] is None for r in rows) == 400
    for b, got in by.items():
        room = 70 // max(r[3] for r in got)
        places = sorted(got, key=lambda r: r[:2])
        assert [r[:2] for r in places] == [(i // room, i % room) for i in range(len(got))]
        known = [r[2] for r in places if r[2] is not None]
        assert known == sorted(known) and all(r[2] is None for r in places[len(known) :])


def test_batches_keep_the_budget(spark):
    docs = table(spark, SMALL, "documents")
    rows = packing.pack(docs, buckets=5, token_budget=3000).collect()
    lengths = {r["doc_id"]: len(r["text"].split()) for r in docs.collect()}
    assert {r["doc_id"]: r["n_tokens"] for r in rows} == lengths
    batches = defaultdict(list)
    for r in rows:
        assert r["n_tokens"] <= r["bucket_len"]
        batches[r["bucket"], r["batch_id"]].append(r)
    full = Counter()
    for (bucket, _), b in batches.items():
        room = max(1, 3000 // b[0]["bucket_len"])
        assert len(b) <= room and sorted(r["slot"] for r in b) == list(range(len(b)))
        full[bucket] += len(b) < room
    assert all(n <= 1 for n in full.values())  # only the last batch of a bucket may have room
