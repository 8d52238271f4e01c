"""The whole pipeline against plain Python."""

import math
import re
from collections import Counter, defaultdict

from pyspark.sql import functions as F

import corpus_pipeline
from spanindex.llm import packing
from spanindex.llm.store import table

from .test_operators import SMALL, brute_model, brute_repeats

TOKEN = re.compile(r"[0-9a-z\x80-\U0010ffff]+")


def tokens(text):
    return TOKEN.findall(text.lower())


def grams(text, n):
    t = tokens(text)
    return {" ".join(t[i : i + n]) for i in range(max(1, len(t) - n + 1))} if t else set()


def brute_quality(spark, docs, labels, quantile=0.99):
    trusted = {d for d in labels if all(q == 1 for q in labels[d])}
    fold = {r[0]: r[1] for r in spark.createDataFrame([(d,) for d in docs], "d bigint").select("d", F.pmod(F.xxhash64("d"), F.lit(2)) + 1).collect()}
    models = {f: brute_model([docs[d][0] for d in docs if d in trusted and fold[d] == f]) for f in (1, 2)}
    everything = brute_model([docs[d][0] for d in docs if d in trusted])
    held = defaultdict(list)
    for d in trusted & set(docs):
        v = models[3 - fold[d]](docs[d][0])
        held[docs[d][1]].append(v)
        held[...].append(v)
    limit = {k: sorted(v)[math.ceil(quantile * len(v)) - 1] for k, v in held.items()}
    return {d for d in docs if everything(docs[d][0]) <= limit.get(docs[d][1], limit[...])}


def test_run_is_brute_force(spark):
    docs = {r["doc_id"]: (r["text"], r["lang"]) for r in table(spark, SMALL, "documents").collect()}
    labels = defaultdict(list)
    for r in table(spark, SMALL, "labels").collect():
        labels[r["doc_id"]].append(0 if r["toxic"] == 1 else r["quality"])  # toxic documents are not trusted
    kept = brute_quality(spark, docs, labels)
    texts = {d: docs[d][0] for d in kept}
    gone = defaultdict(set)
    for d, i in brute_repeats(sorted(texts.items()), min_exact=1, min_near=16):
        gone[d].add(i)
    for d, lines in gone.items():
        texts[d] = "\n".join(x for i, x in enumerate(texts[d].split("\n"), 1) if i not in lines)
    texts = {d: t for d, t in texts.items() if d not in gone or t.strip(" \t\n\x0b\f\r")}
    sets = {d: grams(t, 3) for d, t in texts.items()}
    group = {d: d for d in texts}

    def root(d):
        while group[d] != d:
            d = group[d]
        return d

    order = sorted(texts)
    for i, a in enumerate(order):
        for b in order[i + 1 :]:
            shared = len(sets[a] & sets[b])
            if shared and shared * 150 >= 50 * (len(sets[a]) + len(sets[b])):
                x, y = sorted((root(a), root(b)))
                group[y] = x
    texts = {d: t for d, t in texts.items() if root(d) == d}
    bench = set().union(*(grams(r["text"], 8) for r in table(spark, SMALL, "benchmark").collect()))
    texts = {d: t for d, t in texts.items() if not any(" ".join(w[i : i + 8]) in bench for w in [tokens(t)] for i in range(len(w) - 7))}
    want = {d: len(re.findall(r"[^ \t\n\r\f]+", t)) for d, t in texts.items()}

    rows = corpus_pipeline.run(spark, SMALL).collect()
    assert {r["doc_id"]: r["n_tokens"] for r in rows} == want and 0 < len(want) < len(docs)
    lengths = sorted(Counter(n for n in want.values() if n).items())
    cost = lambda i, j: sum(n * (lengths[j - 1][0] - x) for x, n in lengths[i:j])
    best = [0] + [math.inf] * len(lengths)
    for _ in range(16):
        best = [0] + [min(best[i] + cost(i, j) for i in range(j)) for j in range(1, len(lengths) + 1)]
    assert sum(r["bucket_len"] - r["n_tokens"] for r in rows if r["n_tokens"]) == best[-1]
    assert packing.padding(lengths, sorted({r["bucket_len"] for r in rows if r["n_tokens"]})) == best[-1]
