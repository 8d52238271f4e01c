"""Quality filter: interpolated modified Kneser-Ney model over UTF-8 bytes, perplexity quantiles by language.

The model is trained on all trusted documents (every label row of a document says quality 1, none toxic 1).  Byte n-grams are packed into one integer each, so
counts are exact; tasks count locally, and count tables of every order are built by sums and joins that Spark shards on
the packed n-gram.  A document's perplexity is exp of its mean negative log probability per byte, contexts at its start filled with line feeds.  A document is
kept if its perplexity is at most the ``quantile`` of the trusted documents' perplexities in its language; for these thresholds each half of the
trusted documents is scored by a model of the other half.

Defined results
  * null, empty text: perplexity null, rejected (there is nothing to keep);
  * null lang: a language of its own;  a language without trusted documents: the threshold of all trusted ones;
  * no trusted document at all: no threshold, every document with text is kept;
  * null doc_id: scored and judged, never trusted;  contradicting labels: not trusted;
  * repeated rows: judged alike; repeated label rows count once;  ties with the threshold: kept;
  * empty table: no rows;  clashing extra columns are carried through ``keep`` untouched.

The tables grow with the text's distinct n-grams.  Up to ``max_broadcast_grams`` entries they are broadcast for scoring; beyond
that each document's n-gram counts are joined with the sharded tables instead, with the same result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import Workspace, table, tidy
from .textcore import flat_bytes, steps

ORDER = 5
QUANTILE = 0.99
MAX_BROADCAST_GRAMS = 24_000_000
MAX_BROADCAST_IDS = 8_000_000


def packed_grams(texts: pa.Array, order: int) -> tuple[np.ndarray, np.ndarray]:
    """The n-gram that ends at each byte, packed big-endian, and the row of each byte."""
    data, offsets = flat_bytes(texts)
    sizes = np.diff(offsets)
    padded = np.full(len(data) + (order - 1) * len(sizes), 10, dtype=np.int64)
    row = np.repeat(np.arange(len(sizes)), sizes)
    place = np.arange(len(data)) + (order - 1) * (row + 1)
    padded[place] = data
    gram = padded[place]
    for k in range(1, order):
        gram |= padded[place - k] << (8 * k)
    return gram, row


def trusted_ids(labels: DataFrame) -> DataFrame:
    """Documents whose label rows all say quality 1 and none toxic 1; a null toxic says nothing."""
    toxic = F.max(F.coalesce((F.col("toxic") == 1).cast("int"), F.lit(0))).alias("toxic")
    return labels.where("doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("q"), F.count("quality").alias("n"), toxic).where("q = 1 and n > 0 and toxic = 0").select("doc_id")


def _with_trust(docs: DataFrame, labels: DataFrame) -> DataFrame:
    ids = trusted_ids(labels).withColumn("_trusted", F.lit(True)).withColumnRenamed("doc_id", "_label_id")
    if ids.count() <= MAX_BROADCAST_IDS:
        ids = F.broadcast(ids)
    return docs.join(ids, F.col("doc_id") == F.col("_label_id"), "left").drop("_label_id")


def count_grams(texts: DataFrame, order: int) -> DataFrame:
    """fold, gram, c over all rows of the columns fold and text; fold 0 holds the sums of all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0

        def merged() -> tuple[np.ndarray, np.ndarray]:
            keys, counts = map(np.concatenate, zip(*held, strict=True))
            k, inverse = np.unique(keys, return_inverse=True)
            return k, np.bincount(inverse, weights=counts).astype(np.int64)

        def rows(k: np.ndarray, c: np.ndarray) -> pa.RecordBatch:
            return pa.record_batch([pa.array((k >> 56).astype(np.int32)), pa.array(k & ((1 << 56) - 1)), pa.array(c)], names=["fold", "gram", "c"])

        for batch in batches:
            for part in steps(batch, "text"):
                gram, row = packed_grams(part["text"], order)
                fold = part["fold"].to_numpy().astype(np.int64)
                held.append(np.unique(gram | (fold[row] << 56), return_counts=True))
                size += len(held[-1][0])
                if size > 3_000_000:
                    held = [merged()]
                    size = len(held[0][0])
                    if size > 1_500_000:
                        yield rows(*held[0])
                        held, size = [], 0
        if held:
            yield rows(*merged())

    parts = texts.select("fold", "text").mapInArrow(tidy(run), "fold int, gram bigint, c bigint")
    return parts.groupBy("fold", "gram").agg(F.sum("c").alias("c"))


def _discounts(counts: DataFrame) -> dict[int, tuple[float, float, float]]:
    """The three discounts of each fold, from its numbers of n-grams with counts 1 to 4."""
    found = {}
    for r in counts.groupBy("fold").agg(*[F.sum((F.col("c") == i).cast("bigint")) for i in (1, 2, 3, 4)]).collect():
        n = [float(x or 0) for x in r[1:]]
        if min(n) <= 0:
            found[r[0]] = (0.5, 1.0, 1.5)
            continue
        y = n[0] / (n[0] + 2 * n[1])
        raw = (1 - 2 * y * n[1] / n[0], 2 - 3 * y * n[2] / n[1], 3 - 4 * y * n[3] / n[2])
        found[r[0]] = tuple(min(max(d, 0.0), float(i)) for i, d in enumerate(raw, 1))
    return found


def _cut(discounts: dict[int, tuple[float, float, float]]):
    out = F.lit(0.0)
    for fold, (d1, d2, d3) in sorted(discounts.items()):
        out = F.when(F.col("fold") == fold, F.when(F.col("c") == 1, d1).when(F.col("c") == 2, d2).otherwise(d3)).otherwise(out)
    return F.least(out, F.col("c").cast("double"))


def train(texts: DataFrame, ws: Workspace, order: int = ORDER) -> tuple[DataFrame, DataFrame]:
    """(grams: fold, ord, gram, logp; contexts: fold, ord, gram, logg) of the interpolated models of every order.

    logp is the log of the interpolated probability of the last byte after the others; logg that of the weight left to the next
    lower order after a context.  Fold 0 is trained on all texts, every other fold on its own.
    """
    own = ws.save(count_grams(texts, order), "own")
    everything = own.groupBy("gram").agg(F.sum("c").alias("c")).select(F.lit(0).alias("fold"), "gram", "c")
    tables = {order: ws.save(own.union(everything), f"counts{order}")}
    for k in range(order - 1, 0, -1):  # continuation counts: how many bytes come before
        shorter = tables[k + 1].select("fold", F.col("gram").bitwiseAND((1 << 8 * k) - 1).alias("gram"))
        tables[k] = ws.save(shorter.groupBy("fold", "gram").agg(F.count("*").alias("c")), f"counts{k}")
    lower: DataFrame | None = None
    grams, contexts = [], []
    for k in range(1, order + 1):
        c = F.col("c")
        counted = tables[k].select("fold", "gram", F.shiftright("gram", 8).alias("context"), "c", _cut(_discounts(tables[k])).alias("cut"))
        by = counted.groupBy("fold", "context").agg(F.sum("c").alias("total"), F.sum("cut").alias("left"))
        scored = counted.join(by, ["fold", "context"])
        gamma = F.col("left") / F.col("total")
        if lower is None:
            p = (c - F.col("cut")) / F.col("total") + gamma / 256
        else:
            scored = scored.withColumn("rest", F.col("gram").bitwiseAND((1 << 8 * (k - 1)) - 1)).join(lower.select("fold", F.col("gram").alias("rest"), F.col("p").alias("p_rest")), ["fold", "rest"])
            p = (c - F.col("cut")) / F.col("total") + gamma * F.col("p_rest")
        lower = ws.save(scored.select("fold", "gram", p.alias("p")), f"p{k}")
        grams.append(lower.select("fold", F.lit(k).alias("ord"), "gram", F.log("p").alias("logp")))
        contexts.append(by.select("fold", F.lit(k).alias("ord"), F.col("context").alias("gram"), F.log(F.greatest(F.col("left") / F.col("total"), F.lit(1e-12))).alias("logg")))
    all_grams, all_contexts = grams[0], contexts[0]
    for g, x in zip(grams[1:], contexts[1:], strict=True):
        all_grams, all_contexts = all_grams.union(g), all_contexts.union(x)
    return ws.save(all_grams, "grams"), ws.save(all_contexts, "contexts")


def of_fold(model: tuple[DataFrame, DataFrame], fold: int) -> tuple[DataFrame, DataFrame]:
    return tuple(t.where(F.col("fold") == fold).drop("fold") for t in model)


def _arrays(df: DataFrame, order: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    t = df.toArrow()
    o, g, v = (t.column(i).to_numpy() for i in range(3))
    out = {}
    for k in range(1, order + 1):
        at = o == k
        by = np.argsort(g[at])
        out[k] = (g[at][by], v[at][by])
    return out


def _look(tables: tuple[np.ndarray, np.ndarray], wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    keys, values = tables
    if not len(keys):
        return np.zeros(len(wanted), bool), np.zeros(len(wanted))
    spot = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return keys[spot] == wanted, values[spot]


def log_probabilities(gram: np.ndarray, grams: dict, contexts: dict, order: int) -> np.ndarray:
    """Log probability of each packed n-gram's last byte after its others."""
    out = np.zeros(len(gram))
    rest = np.arange(len(gram))
    for k in range(order, 0, -1):
        own = gram[rest] & ((1 << 8 * k) - 1)
        found, value = _look(grams[k], own)
        out[rest[found]] += value[found]
        rest, own = rest[~found], own[~found]
        if not len(rest):
            return out
        seen, weight = _look(contexts[k], own >> 8)
        out[rest[seen]] += weight[seen]
    out[rest] += -np.log(256)
    return out


def scores(docs: DataFrame, model: tuple[DataFrame, DataFrame], order: int = ORDER, max_broadcast_grams: int = MAX_BROADCAST_GRAMS) -> DataFrame:
    """The documents with a column _nll: mean negative log probability a byte, null where there is no byte."""
    grams, contexts = model
    if grams.count() + contexts.count() > max_broadcast_grams:
        return _scores_by_join(docs, model, order)
    shared = docs.sparkSession.sparkContext.broadcast((_arrays(grams, order), _arrays(contexts, order)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams, contexts = shared.value
        for batch in batches:
            for part in steps(batch, "text"):
                gram, row = packed_grams(part["text"], order)
                # frequent n-grams repeat within a step: look each up once
                kinds, inverse = np.unique(gram, return_inverse=True)
                logp = log_probabilities(kinds, grams, contexts, order)[inverse]
                n = np.bincount(row, minlength=part.num_rows)
                total = np.bincount(row, weights=logp, minlength=part.num_rows)
                mean = pa.array(-total / np.maximum(n, 1), pa.float64(), mask=n == 0)
                yield pa.RecordBatch.from_arrays([*part.columns, mean], names=[*part.schema.names, "_nll"])

    from pyspark.sql.types import DoubleType, StructField, StructType

    return docs.mapInArrow(tidy(run), StructType([*docs.schema.fields, StructField("_nll", DoubleType())]))


def _scores_by_join(docs: DataFrame, model: tuple[DataFrame, DataFrame], order: int) -> DataFrame:
    """Scores through joins of each document's n-gram counts with the sharded tables."""
    grams, contexts = model

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in steps(batch, "text"):
                gram, row = packed_grams(part["text"], order)
                kinds, counts = np.unique(np.stack([row, gram]), axis=1, return_counts=True)
                keys = part["_key"].take(pa.array(kinds[0])) if len(counts) else part["_key"].slice(0, 0)
                yield pa.record_batch([keys, pa.array(kinds[1]), pa.array(counts, pa.int64())], names=["_key", "gram", "n"])

    keyed = docs.withColumn("_key", F.sha2(F.col("text"), 256))
    asked = keyed.where("text is not null").select("_key", "text").dropDuplicates(["_key"]).mapInArrow(tidy(run), "_key string, gram bigint, n bigint")
    kinds = asked.select("gram").distinct().select("gram", F.lit(0.0).alias("sum"), F.lit(False).alias("done"))
    for k in range(order, 0, -1):
        kinds = kinds.withColumn("own", F.col("gram").bitwiseAND((1 << 8 * k) - 1))
        g = grams.where(F.col("ord") == k).select(F.col("gram").alias("own"), "logp")
        x = contexts.where(F.col("ord") == k).select(F.col("gram").alias("context"), "logg")
        kinds = kinds.join(g, "own", "left").withColumn("context", F.shiftright("own", 8)).join(x, "context", "left")
        gain = F.when(F.col("done"), 0.0).when(F.col("logp").isNotNull(), F.col("logp")).otherwise(F.coalesce("logg", F.lit(0.0)))
        kinds = kinds.select("gram", (F.col("sum") + gain).alias("sum"), (F.col("done") | F.col("logp").isNotNull()).alias("done"))
    kinds = kinds.select("gram", (F.col("sum") - F.when(F.col("done"), 0.0).otherwise(float(np.log(256)))).alias("logp"))
    nll = asked.join(kinds, "gram").groupBy("_key").agg((-F.sum(F.col("n") * F.col("logp")) / F.sum("n")).alias("_nll"))
    return keyed.join(nll, "_key", "left").drop("_key")


def judge(docs: DataFrame, labels: DataFrame, order: int = ORDER, quantile: float = QUANTILE, workspace: Workspace | None = None, max_broadcast_grams: int = MAX_BROADCAST_GRAMS) -> DataFrame:
    """The documents with perplexity, threshold and keep in columns _perplexity, _threshold and _keep."""
    ws = workspace or Workspace(docs.sparkSession, "quality")
    trusted = _with_trust(docs.select("doc_id", "lang", "text"), labels).where("_trusted and text is not null")
    trusted = trusted.withColumn("fold", (F.pmod(F.xxhash64("doc_id"), F.lit(2)) + 1).cast("int"))
    model = train(trusted, ws, order)
    # each half of the trusted documents is scored by the model of the other: thresholds hold for text that the model hasn't seen
    held_out = [scores(trusted.where(F.col("fold") == own), of_fold(model, 3 - own), order, max_broadcast_grams) for own in (1, 2)]
    known = ws.save(held_out[0].union(held_out[1]).select("lang", "_nll").where("_nll is not null"), "trusted")
    limits = known.groupBy("lang").agg(F.percentile_approx("_nll", quantile, 10000).alias("_limit"))
    overall = known.agg(F.percentile_approx("_nll", quantile, 10000)).first()[0]
    limits = ws.save(limits.withColumnRenamed("lang", "_limit_lang"), "limits")
    scored = scores(docs, of_fold(model, 0), order, max_broadcast_grams).join(F.broadcast(limits), F.col("lang").eqNullSafe(F.col("_limit_lang")), "left")
    limit = F.coalesce("_limit", F.lit(overall if overall is not None else float("inf")))
    return scored.select(*docs.columns, F.exp("_nll").alias("_perplexity"), F.exp(limit).alias("_threshold"), (F.col("_nll").isNotNull() & (F.col("_nll") <= limit)).alias("_keep"))


def keep(docs: DataFrame, labels: DataFrame, order: int = ORDER, quantile: float = QUANTILE) -> DataFrame:
    """The documents of good quality, in their own columns."""
    return judge(docs, labels, order, quantile).where("_keep").select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    return judge(docs, table(spark, sf_dir, "labels")).where("_keep").select("doc_id", "lang", F.col("_perplexity").alias("perplexity"), F.col("_threshold").alias("threshold"))
