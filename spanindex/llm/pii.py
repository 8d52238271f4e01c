"""Personal data and secrets by weak supervision.

A scout finds candidate spans; five kinds of labelers - strict pattern, gazetteer, context words, checksum, shape - vote yes, no or abstain on each.
Expectation-maximisation over the counts of vote patterns estimates how reliable each labeler is, without any labelled data, and gives every pattern a posterior.
A logistic span classifier is then trained on those posteriors over features of the span itself, and it alone decides.

Kinds: email, ip, phone, card, secret, number (any other run of digits, the negative evidence).

Defined results
  * null, empty text: no spans;  null doc_id: reported with its null id;  repeated rows: reported once each;
  * spans never overlap (the scout reads left to right);  positions are characters from 0, end exclusive;
  * no candidate at all or an empty table: no rows;  other columns are ignored.

Everything is counted over all candidates: what reaches the driver is one row for each distinct vote pattern and each distinct feature tuple, both bounded by
construction (3 ** 5 votes and the product of the small feature domains), never a row for a span.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import Workspace, table, tidy
from .textcore import steps

KINDS = ("email", "ip", "phone", "card", "secret", "number")
LABELERS = ("pattern", "gazetteer", "context", "checksum", "shape")
N_VOTES = 3 ** len(LABELERS)

SCOUT = re.compile(
    r"(?P<email>[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,24})"
    r"|(?P<secret>\b(?:token|password|passwd|pwd|secret|api[_-]?key|access[_-]?key)\b\s{0,3}[=:]\s{0,3}[\"']?[A-Za-z0-9+/_\-]{8,}[\"']?)"
    r"|(?P<ip>(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d.]*\d))"
    r"|(?P<phone>\+\d[\d ().-]{5,22}\d|\(\d{2,4}\) ?\d[\d .-]{4,12}\d|(?<!\d)\d{3}[-. ]\d{3}[-. ]\d{4}(?!\d))"
    r"|(?P<card>(?<![\d.])(?:\d{4}[ -]){3}\d{1,7}(?!\d)|(?<![\d.])\d{13,19}(?!\d))"
    r"|(?P<number>\d[\d.,:/-]*)",
    re.IGNORECASE,
)
_MAY = r"[0-9@]|(?i)(?:token|password|passwd|pwd|secret|key)\b\s{0,3}[=:]"

TOP_DOMAINS = frozenset("com org net edu gov info io de fr es uk eu it nl ch at us ca mx br example".split())
SECRET_WORDS = frozenset("token password passwd pwd secret apikey accesskey".split())
CARD_PREFIXES = ("4", "51", "52", "53", "54", "55", "34", "37", "36", "38", "6011", "65", "35", "22", "23", "24", "25", "26", "27")
COUNTRY_CODES = frozenset("1 7 20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98".split())
FOR = {
    "email": ("mail", "email", "contact", "write"),
    "ip": ("ip", "host", "server", "address", "from"),
    "phone": ("phone", "tel", "call", "mobile", "fax"),
    "card": ("card", "visa", "iban", "account", "payment"),
    "secret": ("token", "password", "secret", "key"),
    "number": (),
}
AGAINST = ("version", "license", "section", "page", "chapter", "figure", "table", "isbn", "order", "cc", "nc", "no")
_WORD = re.compile(r"[^\W\d_]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def votes(kind: str, span: str, before: str) -> int:
    """The labelers' votes as one number in base 3: 0 abstain, 1 no, 2 yes."""
    digits = "".join(c for c in span if "0" <= c <= "9")
    words = [w.lower() for w in _WORD.findall(before)][-4:]
    v = dict.fromkeys(LABELERS, 0)
    v["pattern"] = 1 if kind == "number" else 2
    if kind == "ip":
        parts = [int(x) for x in span.split(".")]
        v["pattern"] = 2 if all(x <= 255 for x in parts) and parts[0] else 1
        v["gazetteer"] = 1 if parts[0] in (0, 127) else 2 if 0 < parts[0] < 256 else 1
        v["shape"] = 2 if len(digits) >= 7 else 0
    elif kind == "email":
        v["gazetteer"] = 2 if span.rsplit(".", 1)[1].lower() in TOP_DOMAINS else 0
        v["shape"] = 2 if 5 < len(span) < 64 else 0
    elif kind == "phone":
        v["pattern"] = 2 if 7 <= len(digits) <= 15 else 1
        v["gazetteer"] = 2 if span[0] == "+" and any(digits.startswith(c) for c in (digits[:1], digits[:2]) if c in COUNTRY_CODES) else 0
        v["shape"] = 2 if len(digits) >= 10 else 0
    elif kind == "card":
        v["gazetteer"] = 2 if digits.startswith(CARD_PREFIXES) else 0
        v["checksum"] = 2 if luhn(digits) else 0
        v["shape"] = 2 if len(digits) == 16 else 0
    elif kind == "secret":
        value = re.split(r"[=:]", span, maxsplit=1)[1].strip(" \"'")
        name = re.sub(r"[^a-z]", "", re.split(r"[=:]", span, maxsplit=1)[0].lower())
        v["gazetteer"] = 2 if name in SECRET_WORDS else 0
        v["shape"] = 2 if len(set(value.lower())) >= 6 and any(c.isdigit() for c in value) else 1
    else:
        v["shape"] = 1 if len(digits) < 7 else 0
        v["gazetteer"] = 1 if re.fullmatch(r"\d{1,2}(?:\.\d{1,2}){0,2}\.?|(?:19|20)\d\d", span) else 0
    if any(w in FOR[kind] for w in words):
        v["context"] = 2
    elif any(w in AGAINST for w in words[-2:]):
        v["context"] = 1
    code = 0
    for name in LABELERS:
        code = code * 3 + v[name]
    return code


#: Feature domains: kind, length class, digit-share class, separator class, letters beside digits.
FEATURES = ((len(KINDS)), 8, 5, 4, 2)


def features(kind: str, span: str) -> int:
    n = len(span)
    digits = sum("0" <= c <= "9" for c in span)
    f = (
        KINDS.index(kind),
        min(7, n.bit_length()),
        min(4, digits * 5 // n),
        min(3, sum(span.count(c) for c in ".-: ")),
        int(any(c.isalpha() for c in span)),
    )
    code = 0
    for value, size in zip(f, FEATURES, strict=True):
        code = code * size + value
    return code


def _one_hot(code: np.ndarray) -> np.ndarray:
    parts, rest = [], code.copy()
    for size in reversed(FEATURES):
        parts.append((rest % size, size))
        rest //= size
    return np.concatenate([np.ones((len(code), 1)), *(np.eye(size)[v] for v, size in reversed(parts))], axis=1)


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id, kind, start, end, span, votes, features of every candidate span."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in steps(batch, "text"):
                maybe = part.filter(pc.fill_null(pc.match_substring_regex(part["text"], _MAY), False))
                rows = []
                for doc, text in zip(maybe["doc_id"].to_pylist(), maybe["text"].to_pylist(), strict=True):
                    for m in SCOUT.finditer(text):
                        kind, span = m.lastgroup, m.group()
                        rows.append((doc, kind, m.start(), m.end(), span, votes(kind, span, text[max(0, m.start() - 40) : m.start()]), features(kind, span)))
                if rows:
                    types = (pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.string(), pa.int32(), pa.int32())
                    yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=["doc_id", "kind", "start", "end", "span", "votes", "features"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id bigint, kind string, start int, end int, span string, votes int, features int")


def reliabilities(code: np.ndarray, n: np.ndarray, rounds: int = 200) -> tuple[np.ndarray, np.ndarray, float]:
    """Expectation-maximisation on vote-pattern counts: posterior of each pattern, P(vote | class) of each labeler, prior.

    Abstaining says nothing.  Starts from the majority vote.
    """
    ballots = np.stack([code // 3 ** (len(LABELERS) - 1 - i) % 3 for i in range(len(LABELERS))], axis=1)
    yes, no = (ballots == 2).sum(axis=1), (ballots == 1).sum(axis=1)
    post = (yes + 1) / (yes + no + 2)
    rates = np.zeros((len(LABELERS), 2))
    prior = 0.5
    for _ in range(rounds):
        prior = float(np.clip((post * n).sum() / n.sum(), 0.01, 0.99))
        for i in range(len(LABELERS)):
            cast = ballots[:, i] > 0
            for c, weight in ((0, (1 - post) * n), (1, post * n)):
                # Laplace smoothing, and prior belief that a labeler is better than chance
                good = weight[cast & (ballots[:, i] == (2 if c else 1))].sum()
                rates[i, c] = (good + 8) / (weight[cast].sum() + 10)
        odds = np.full(len(code), np.log(prior / (1 - prior)))
        for i in range(len(LABELERS)):
            odds += np.where(ballots[:, i] == 2, np.log(rates[i, 1] / (1 - rates[i, 0])), 0)
            odds += np.where(ballots[:, i] == 1, np.log((1 - rates[i, 1]) / rates[i, 0]), 0)
        fresh = 1 / (1 + np.exp(-np.clip(odds, -50, 50)))
        if np.abs(fresh - post).max() < 1e-9:
            break
        post = fresh
    return post, rates, prior


def fit(code: np.ndarray, positive: np.ndarray, total: np.ndarray, rounds: int = 50, ridge: float = 1e-2) -> np.ndarray:
    """Weights of a logistic model over one-hot features, by Newton steps on weighted soft labels."""
    x = _one_hot(code)
    w = np.zeros(x.shape[1])
    share, weight = positive / total, total / total.sum()
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (weight * (p - share)) + ridge / len(code) * w
        hessian = (x * (weight * p * (1 - p))[:, None]).T @ x + ridge / len(code) * np.eye(len(w))
        step = np.linalg.solve(hessian + 1e-9 * np.eye(len(w)), gradient)
        w -= np.clip(step, -4, 4)
        if np.abs(step).max() < 1e-8:
            break
    return w


def find(docs: DataFrame, at_least: float = 0.5, workspace: Workspace | None = None) -> DataFrame:
    """doc_id, kind, start, end, span, probability: the spans that the trained classifier takes for personal data or secrets."""
    spark = docs.sparkSession
    ws = workspace or Workspace(spark, "pii")
    found = ws.save(candidates(docs), "candidates")
    patterns = found.groupBy("votes").count().orderBy("votes").collect()
    if not patterns:
        return found.select("doc_id", "kind", "start", "end", "span", F.lit(0.0).alias("probability"))
    code, n = (np.array(c) for c in zip(*patterns, strict=True))
    post, _, _ = reliabilities(code, n.astype(np.float64))
    soft = spark.createDataFrame(list(zip(code.tolist(), post.tolist(), strict=True)), "votes int, posterior double")
    tuples = found.groupBy("features", "votes").count().join(F.broadcast(soft), "votes").groupBy("features").agg(F.sum(F.col("posterior") * F.col("count")).alias("positive"), F.sum("count").alias("total")).orderBy("features").collect()
    kinds, positive, total = (np.array(c) for c in zip(*tuples, strict=True))
    weights = fit(kinds, positive.astype(np.float64), total.astype(np.float64))
    p = 1 / (1 + np.exp(-np.clip(_one_hot(kinds) @ weights, -30, 30)))
    chances = spark.createDataFrame([(k, round(x, 6)) for k, x in zip(kinds.tolist(), p.tolist(), strict=True)], "features int, probability double")
    return found.join(F.broadcast(chances), "features").where(F.col("probability") >= at_least).select("doc_id", "kind", "start", "end", "span", "probability")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find(table(spark, sf_dir, "documents"))
