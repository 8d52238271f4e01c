"""What the review of round 2 found of op5: links that were left out."""

import re
from collections import defaultdict
from itertools import combinations

from spanindex.llm import nearjoin

WORDS = [f"w{i}" for i in range(40)]
TEXT, OTHER = " ".join(WORDS), " ".join(f"v{i}" for i in range(40))


def near(text, *places):
    """The text with other words at these places."""
    return " ".join(f"x{i}" if i in places else w for i, w in enumerate(text.split()))


def brute_links(rows, n=3, percent=50):
    """Pairs of ids whose sets, each the grams of all rows of an id, reach the threshold."""
    sets = defaultdict(set)
    for d, text in rows:
        w = re.findall(r"[0-9a-z\x80-\U0010ffff]+", (text or "").lower())
        if d is not None and w:
            sets[d] |= {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))}
    return {(a, b) for a, b in combinations(sorted(sets), 2) if 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])}


def test_texts_of_one_id_are_one_document(spark):
    rows = [(1, TEXT), (2, TEXT), (2, OTHER), (3, near(OTHER, 9) + " . " + near(TEXT, 9)), (4, OTHER), (4, None), (4, OTHER), (5, near(OTHER, 3, 30)), (None, OTHER), (6, "w1"), (6, "w1 w2"), (7, "w1 w2"), (7, "W1")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = brute_links(rows)
    assert (2, 3) in want and (6, 7) in want and (4, 5) in want
    # a copy's links are its keeper's; no copies but 6 and 7 here
    assert {(r["doc_a"], r["doc_b"]) for r in nearjoin.join(docs.repartition(3)).collect()} == want


def classes(links):
    """The least id that each id is linked to by any number of links."""
    root = {}
    for a, b in sorted(links):
        x, y = root.setdefault(a, a), root.setdefault(b, b)
        root.update({d: min(x, y) for d, r in root.items() if r in (x, y)})
    return root


def test_every_link_counts(spark, monkeypatch):
    chain = [near(TEXT, *range(3, 3 + 8 * k, 8)) for k in range(5)]
    texts = [chain[4], chain[0], chain[0], "!" + chain[0], chain[2], chain[2], chain[1], OTHER, near(OTHER, 20), near(OTHER, 20), "z", "z", None, "", "- -", chain[3]]
    rows = [*((i * 7 % 101, t) for i, t in enumerate(texts, 1)), (None, OTHER), (7, chain[4]), (7, None)]
    found = brute_links(rows)
    lone = {d for d, _ in rows if d is not None}
    degree, root = {d: sum(d in p for p in found) for d in lone}, classes(found)
    want = sorted((d, root.get(d, d), degree[d]) for d in lone)
    assert len(found) > len({frozenset(p) for p in found if p[0] == root[p[0]]}) and 0 in degree.values()
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    got = nearjoin.links(docs)
    assert got.columns == ["doc_id", "class_id", "n_links"] and sorted(map(tuple, got.collect())) == want
    monkeypatch.setattr(nearjoin, "BLOCK_DOCS", 1)
    monkeypatch.setattr(nearjoin, "MAX_BROADCAST_IDS", 0)
    assert sorted(map(tuple, nearjoin.links(docs).collect())) == want
    assert nearjoin.links(docs.limit(0)).count() == 0


def test_rows_are_the_documents(spark):
    # forty near copies of one text: 780 links in 40 rows
    docs = spark.createDataFrame([(i, near(TEXT, i)) for i in range(40)], "doc_id bigint, text string")
    links = brute_links([tuple(r) for r in docs.collect()])
    rows = nearjoin.links(docs).collect()
    assert len(rows) == 40 and sum(r["n_links"] for r in rows) == 2 * len(links) and {r["class_id"] for r in rows} == {0}
