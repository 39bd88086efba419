"""Toxicity by a small convolutional text classifier in numpy.

Words are embedded by two hashes each, so that a chance collision with a toxic word needs both. Filters of several widths run
over a document's words, their largest responses feed a logistic layer. Training is on the driver, on at most ``most_docs``
labelled documents and ``most_words`` words (a text that reaches the budget is cut there) in the order of a hash of doc_id; scoring is one pass over all whole texts, without a
shuffle. Thresholds for rejection are calibrated by language on all labelled documents of a fold that trains nothing, by counts of
scores in narrow bins; the labels behind them enter no score but through one shift of all scores.

Defined cases: a null or empty text scores as one without words; a null doc_id is never a training row; a document's label is the
largest of its label rows; languages without enough calibration rows take the threshold over all, as do documents without a lang column; repeated
rows are scored one by one; other columns pass through.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from graftwork.llm.common import Roller, blocks, byte_codes, text_bytes, tidied, trim, word_hashes, word_spans, word_table
from graftwork.session import discard, stash


@dataclass(frozen=True)
class Settings:
    buckets: int = 1 << 16
    dims: int = 4
    widths: tuple[int, ...] = (1, 2, 3)
    filters: int = 4
    most_docs: int = 12_000
    most_words: int = 3_000_000
    epochs: int = 6
    batch: int = 64
    rate: float = 0.02
    seed: int = 11


@dataclass
class Model:
    settings: Settings
    tables: list[np.ndarray]
    filters: list[np.ndarray]
    biases: list[np.ndarray]
    weights: np.ndarray
    bias: float
    extra: dict = field(default_factory=dict)


def slots(hashes: np.ndarray, s: Settings) -> np.ndarray:
    """Two bucket numbers of each word: rows of (first, second)."""
    mask = np.uint64(s.buckets - 1)
    return np.stack([(hashes & mask), ((hashes >> np.uint64(32)) & mask)], axis=1).astype(np.int32)


def word_slots(raw: np.ndarray, offsets: np.ndarray, s: Settings, roller: Roller) -> tuple[np.ndarray, np.ndarray]:
    inside, fold = word_table("plain")
    starts, ends, at = word_spans(raw, offsets, inside)
    return slots(word_hashes(roller, byte_codes(), raw, fold, starts, ends), s), at


def respond(model: Model, words: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(largest response of each filter, where it was) for every document; documents without words respond with 0."""
    s, n = model.settings, len(at) - 1
    total = s.filters * len(s.widths)
    top, where = np.zeros((n, total), np.float32), np.full((n, total), -1, np.int64)
    if not len(words):
        return top, where
    x = np.concatenate([t[words[:, j]] for j, t in enumerate(model.tables)], axis=1)
    size = np.diff(at)
    full = np.flatnonzero(size > 0)
    for k, (width, w, b) in enumerate(zip(s.widths, model.filters, model.biases, strict=True)):
        z = x @ w[0]
        for j in range(1, width):  # words past the document's end count as zeros
            y = x[j:] @ w[j]
            crosses = np.unique(np.concatenate([at[full + 1] - 1 - i for i in range(j)]))
            keep = np.ones(len(y), bool)
            keep[crosses[(crosses >= 0) & (crosses < len(y))]] = False
            z[: len(y)] += np.where(keep[:, None], y, 0)
        z = np.maximum(z + b, 0)
        cols = slice(k * s.filters, (k + 1) * s.filters)
        best = np.maximum.reduceat(z, at[full], axis=0)
        top[full, cols] = best
        if model.extra.get("train"):
            doc = np.repeat(full, size[full])
            for f in range(s.filters):
                hit = np.flatnonzero((z[:, f] == top[doc, k * s.filters + f]) & (z[:, f] > 0))
                where[doc[hit[::-1]], k * s.filters + f] = hit[::-1]
    return top, where


def logit(model: Model, top: np.ndarray) -> np.ndarray:
    return top.astype(np.float64) @ model.weights.astype(np.float64) + model.bias


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def probability(model: Model, top: np.ndarray) -> np.ndarray:
    return sigmoid(logit(model, top))


def start_model(s: Settings, words: np.ndarray, at: np.ndarray, labels: np.ndarray) -> Model:
    """Embeddings start from each bucket's log-odds of standing in a toxic document, filters from their sum plus noise."""
    rng, tables = np.random.default_rng(s.seed), []
    doc = np.repeat(np.arange(len(labels)), np.diff(at))
    n_pos, n_neg = max(1, int(labels.sum())), max(1, int((1 - labels).sum()))
    for j in range(2):
        pairs = np.unique(doc * s.buckets + words[:, j]) if len(words) else np.empty(0, np.int64)
        pos = np.bincount(pairs % s.buckets, weights=labels[pairs // s.buckets], minlength=s.buckets)
        neg = np.bincount(pairs % s.buckets, minlength=s.buckets) - pos
        odds = np.log((pos + 0.5 * n_pos / n_neg + 1e-3) / n_pos) - np.log((neg + 0.5) / n_neg)
        t = rng.normal(0, 0.05, (s.buckets, s.dims)).astype(np.float32)
        t[:, 0] = np.clip(odds, -3, 5)
        t[pos + neg == 0, 0] = -3
        tables.append(t)
    filters, biases = [], []
    for w in s.widths:
        f = rng.normal(0, 0.05, (w, 2 * s.dims, s.filters)).astype(np.float32)
        f[0, 0] = f[0, s.dims] = 0.5 + rng.uniform(0, 0.1, s.filters)
        filters.append(f)
        biases.append(np.linspace(-2.0, 0.0, s.filters, dtype=np.float32))
    total = s.filters * len(s.widths)
    return Model(s, tables, filters, biases, np.full(total, 0.5, np.float32), -2.0)


def fit(words: np.ndarray, at: np.ndarray, labels: np.ndarray, s: Settings = Settings()) -> Model:
    """Gradient descent with momentum-free adaptive steps; only the places of the largest responses carry gradients."""
    model = start_model(s, words, at, labels)
    model.extra["train"] = True
    rng, n = np.random.default_rng(s.seed + 1), len(labels)
    if not n or not labels.sum() or labels.all():
        model.extra = {}
        return model
    params = [*model.filters, *model.biases, model.weights]
    squares = [np.zeros_like(p) for p in params]
    t_squares = [np.zeros(len(t), np.float32) for t in model.tables]
    b_square = 0.0
    balance = np.where(labels > 0, 0.5 * n / labels.sum(), 0.5 * n / (n - labels.sum()))
    balance = np.sqrt(balance)
    for _ in range(s.epochs):
        order = rng.permutation(n)
        for lo in range(0, n, s.batch):
            docs = order[lo : lo + s.batch]
            size = at[docs + 1] - at[docs]
            part = np.concatenate([words[at[d] : at[d + 1]] for d in docs])
            here = np.concatenate([[0], np.cumsum(size)])
            top, where = respond(model, part, here)
            p = probability(model, top)
            g = ((p - labels[docs]) * balance[docs] / len(docs)).astype(np.float32)
            grads = [np.zeros_like(x) for x in params]
            grads[-1] = top.T @ g + 1e-4 * model.weights
            back = g[:, None] * model.weights[None, :]
            touched: list[tuple[np.ndarray, np.ndarray]] = []
            stops = here[1:]
            for k, width in enumerate(s.widths):
                for f in range(s.filters):
                    c = k * s.filters + f
                    d = np.flatnonzero(where[:, c] >= 0)
                    if not len(d):
                        continue
                    gz = back[d, c]
                    grads[len(s.widths) + k][f] = gz.sum()
                    for j in range(width):
                        pos = where[d, c] + j
                        ok = pos < stops[d]
                        w = part[pos[ok]]
                        x = np.concatenate([t[w[:, i]] for i, t in enumerate(model.tables)], axis=1)
                        grads[k][j, :, f] = gz[ok] @ x
                        touched.append((w, gz[ok][:, None] * model.filters[k][j, :, f][None, :]))
            for p_, g_, q_ in zip(params, grads, squares, strict=True):
                q_ += g_ * g_
                p_ -= s.rate * g_ / (np.sqrt(q_) + 1e-6)
            b_square += float(g.sum()) ** 2
            model.bias -= s.rate * float(g.sum()) / (b_square**0.5 + 1e-6)
            w = np.concatenate([t[0] for t in touched]) if touched else np.empty((0, 2), np.int32)
            gx = np.concatenate([t[1] for t in touched]) if touched else np.empty((0, 2 * s.dims), np.float32)
            for i, t in enumerate(model.tables):
                ids, back_to = np.unique(w[:, i], return_inverse=True)
                total = np.zeros((len(ids), s.dims), np.float32)
                np.add.at(total, back_to, gx[:, i * s.dims : (i + 1) * s.dims])
                t_squares[i][ids] += (total**2).sum(axis=1)
                t[ids] -= s.rate * total / (np.sqrt(t_squares[i][ids])[:, None] + 1e-6)
    model.extra = {}
    return model


#: Scores are counted in bins of 1 / FINE of the logit, within +-WIDE.
FINE, WIDE = 64, 40


def best_cut(bins: np.ndarray, rows: np.ndarray, positive: np.ndarray) -> float:
    """The logit with the best F1 as a threshold, from counts by bin; ties go to the higher one. Infinite without a positive row."""
    if not len(bins) or not positive.sum():
        return float("inf")
    order = np.argsort(-bins)
    b, hit, seen = bins[order], np.cumsum(positive[order]), np.cumsum(rows[order])
    k = int(np.argmax(2 * hit / (seen + positive.sum())))
    below = (b[k + 1] + 1) / FINE if k + 1 < len(b) else -WIDE
    return float((b[k] / FINE + below) / 2)


def known_labels(labels: DataFrame, folds: tuple[int, ...]) -> DataFrame:
    """(doc_id, toxic) of the labelled documents in the given folds."""
    known = labels.where("doc_id IS NOT NULL AND toxic IS NOT NULL").where(in_folds(folds))
    return known.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))


def in_folds(folds: tuple[int, ...]):
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(5)).isin(*folds)


def training_rows(docs: DataFrame, labels: DataFrame, s: Settings, train_folds: tuple[int, ...]) -> list:
    """At most ``most_docs`` labelled rows of the given folds and ``most_words`` words of them, as bucket numbers, in the order of a hash.

    The words are written first; the driver reads their numbers, and then the words within the budget only. The text that
    reaches the budget is cut there. Rows of one document count as rows.
    """
    known = known_labels(labels, train_folds).withColumn("draw", F.xxhash64(F.col("doc_id"), F.lit(s.seed)))
    chosen = known.orderBy("draw", "doc_id").limit(s.most_docs)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")

    def run(batches):
        roller = Roller()
        for b in blocks(batches, "text", 4 << 20):
            words, at = word_slots(*text_bytes(b.column("text")), s, roller)
            packed = [words[at[i] : min(at[i + 1], at[i] + s.most_words)].tobytes() for i in range(b.num_rows)]
            yield pa.RecordBatch.from_pydict({"doc_id": b.column("doc_id").cast(pa.int64()), "toxic": b.column("toxic"), "draw": b.column("draw"), "words": pa.array(packed, pa.binary())})

    drawn = stash(rows.mapInArrow(tidied(run), "doc_id long, toxic int, draw long, words binary"), "training-words")
    sizes = drawn.groupBy("draw").agg(F.sum(F.octet_length("words")).alias("bytes")).orderBy("draw").collect()
    spent = np.cumsum([r["bytes"] for r in sizes])
    last = sizes[min(int(np.searchsorted(spent, 8 * s.most_words)), len(sizes) - 1)]["draw"] if sizes else 0
    got = drawn.where(F.col("draw") <= F.lit(last))
    budget = F.lit(8 * s.most_words)
    before = F.sum(F.octet_length("words")).over(Window.orderBy("draw", "doc_id", "words").rowsBetween(Window.unboundedPreceding, -1))
    within = got.withColumn("room", budget - F.coalesce(before, F.lit(0))).where("room > 0")
    out = within.select("doc_id", "toxic", "draw", F.substring("words", F.lit(1), F.col("room").cast("int")).alias("words")).collect()
    discard(drawn)
    return out


def calibration(docs: DataFrame, labels: DataFrame, model: Model, folds: tuple[int, ...]) -> DataFrame:
    """(lang, bin, rows, positive) of all labelled rows of the given folds; only ids and bins meet the labels."""
    sent = docs.sparkSession.sparkContext.broadcast((model.tables, model.filters, model.biases, model.weights, model.bias))
    settings = model.settings

    def run(batches):
        m, roller = Model(settings, *sent.value), Roller()
        for b in blocks(batches, "text", 2 << 20):
            words, at = word_slots(*text_bytes(b.column("text")), settings, roller)
            x = np.clip(logit(m, respond(m, words, at)[0]), -WIDE, WIDE)
            yield pa.RecordBatch.from_pydict({"doc_id": b.column("doc_id").cast(pa.int64()), "lang": b.column("lang").cast(pa.string()), "bin": pa.array(np.floor(x * FINE).astype(np.int32))})

    lang = F.col("lang").cast("string") if "lang" in docs.columns else F.lit("")
    own = docs.where("doc_id IS NOT NULL").where(in_folds(folds)).select("doc_id", "text", lang.alias("lang"))
    scored = own.mapInArrow(tidied(run), "doc_id long, lang string, bin int").join(known_labels(labels, folds), "doc_id")
    return scored.groupBy("lang", "bin").agg(F.count(F.lit(1)).alias("rows"), F.sum("toxic").alias("positive"))


def train(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> tuple[Model, dict[str, float]]:
    """(model, thresholds by language; the key '' holds the one for all others). Fold 0 is never read, fold 1 only calibrates."""
    rows = sorted(training_rows(docs, labels, s, (2, 3, 4)), key=lambda r: (r["draw"], r["doc_id"], bytes(r["words"])))
    parts = [np.frombuffer(bytes(r["words"]), np.int32).reshape(-1, 2) for r in rows]
    truth = [r["toxic"] for r in rows]
    del rows
    at = np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)
    words = np.concatenate(parts) if parts else np.empty((0, 2), np.int32)
    del parts
    model = fit(words, at, np.array(truth, np.float64), s)
    del words

    counts = stash(calibration(docs, labels, model, (1,)), "calibration")
    every = counts.groupBy("bin").agg(F.sum("rows").alias("rows"), F.sum("positive").alias("positive")).collect()
    enough = counts.where("lang <> ''").groupBy("lang").agg(F.sum("positive").alias("p")).where("p >= 20").select("lang")
    single = counts.join(enough, "lang").collect()

    def cut(rows) -> float:
        return best_cut(*(np.array([r[c] for r in rows], np.int64) for c in ("bin", "rows", "positive")))

    centre = cut(every)
    if np.isfinite(centre):  # moves the best overall threshold to 1/2
        model.bias -= centre
    cuts = {"": 0.5 if np.isfinite(centre) else 1.1}
    for lang in sorted({r["lang"] for r in single}):
        cuts[lang] = float(sigmoid(cut([r for r in single if r["lang"] == lang]) - centre))
    discard(counts)
    trim()
    return model, cuts


def score(docs: DataFrame, model: Model, cuts: dict[str, float], keep_all: bool = True) -> DataFrame:
    """The documents, all columns, with ``score`` from the text alone and ``rejected`` by their language's threshold.

    Columns of these names give way to the new ones. Without ``keep_all``, the documents that are not rejected, as they are.
    """
    sent = docs.sparkSession.sparkContext.broadcast((model.tables, model.filters, model.biases, model.weights, model.bias))
    settings = model.settings
    names = docs.columns
    alias = [f"_c{i}" for i in range(len(names))]
    source = docs.select(*[F.col(f"`{c}`").alias(a) for c, a in zip(names, alias, strict=True)])
    text = alias[names.index("text")]
    schema = ", ".join([*(f"{a} {f.dataType.simpleString()}" for a, f in zip(alias, docs.schema.fields, strict=True)), "_score double"])

    def run(batches):
        m, roller = Model(settings, *sent.value), Roller()
        for b in blocks(batches, text, 2 << 20):
            words, at = word_slots(*text_bytes(b.column(text)), settings, roller)
            p = probability(m, respond(m, words, at)[0])
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p.astype(np.float64))], names=[*b.schema.names, "_score"])

    out = source.mapInArrow(tidied(run), schema)
    cut = F.lit(cuts[""])
    for lang, x in cuts.items():
        if lang and "lang" in names:
            cut = F.when(F.col(alias[names.index("lang")]) == lang, F.lit(x)).otherwise(cut)
    own = [F.col(a).alias(c) for a, c in zip(alias, names, strict=True)]
    if not keep_all:
        return out.where(~(F.col("_score") >= cut)).select(*own)
    own = [c for c, n in zip(own, names, strict=True) if n not in ("score", "rejected")]
    return out.select(*own, F.col("_score").alias("score"), (F.col("_score") >= cut).alias("rejected"))


def judge(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    model, cuts = train(docs, labels, s)
    scored = score(docs.select("doc_id", "text", "lang"), model, cuts)
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(5)) == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "rejected")


def drop_toxic(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """The documents, all columns, that their language's threshold does not reject."""
    model, cuts = train(docs, labels, s)
    return score(docs, model, cuts, keep_all=False)
