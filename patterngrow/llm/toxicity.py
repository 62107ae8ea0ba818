"""Toxicity by a classifier chain of linear models.

The categories are predicted one after the other. The model of a category sees
the words of the text and the probabilities of all earlier categories. In
training those come from out-of-fold predictions (the fold of a document is a
hash of its id), so a later model learns from probabilities as uncertain as the
ones that it will get; at use they come from the earlier final models.

Features are the distinct words of a text (runs of letters, A-Z lower-cased) and
their stems by exact 64-bit hash, and a few shares of character classes. Words are screened by
how unevenly they occur in the category; the vocabulary is at most
``most_words`` per category, so the model has a fixed size and is broadcast.

Training uses at most ``most_labelled`` labelled documents, the ones with the
lowest hashes of their ids; counts of unlabelled text play no part. Scoring reads
every whole text in Arrow batches.

Odd input: null texts are empty and score by their shares alone; labelled rows
with a null label or without a document are ignored; repeated rows score alike;
without any label of both kinds a category gets the constant share of its
positives (0 without labels); an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .kernels import ascii_lower_table, letter_separators, slices_of, string_bytes, word_hashes, word_spans
from .shared import modest_batches, release_memory, releasing

SHARES = 6

#: A word counts as a whole and by its first four and five bytes, which stand for its stem.
STEMS = (1 << 40, 5, 4)


def describe(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Per text: its ascending distinct word hashes, and its shares."""
    sep, low = letter_separators(), ascii_lower_table()
    upper, mark, digit = (np.zeros(256, dtype=bool) for _ in range(3))
    upper[65:91] = True
    digit[48:58] = True
    mark[33:48] = mark[58:65] = mark[91:97] = mark[123:127] = True
    all_offsets, everything = string_bytes(column)
    for i, j in slices_of(all_offsets, 1 << 20):
        offsets = all_offsets[i : j + 1] - all_offsets[i]
        raw = everything[all_offsets[i] : all_offsets[j]]
        starts, ends, counts = word_spans(raw, offsets, sep)
        lowered = low[raw]
        h = np.stack([word_hashes(lowered, starts, np.minimum(ends, starts + most)) for most in STEMS]) if len(starts) else np.zeros((len(STEMS), 0), dtype=np.uint64)
        sums = [np.concatenate([[0], np.cumsum(kind[raw])])[offsets] for kind in (upper, mark, digit)]
        at = np.concatenate([[0], np.cumsum(counts)])
        for t in range(j - i):
            words = np.unique(h[:, at[t] : at[t + 1]])
            size, n = max(int(offsets[t + 1] - offsets[t]), 1), max(int(counts[t]), 1)
            shares = np.array([*((s[t + 1] - s[t]) / size for s in sums), len(words) / (len(STEMS) * n), min(size / n, 50.0) / 10.0, np.log1p(size) / 10.0])
            yield words, shares


@dataclass
class Linear:
    """Weights of one category: words (ascending hashes), shares, earlier categories."""

    words: np.ndarray
    weights: np.ndarray
    dense: np.ndarray
    intercept: float
    means: np.ndarray
    scales: np.ndarray

    def logit(self, word_sum, shares: np.ndarray, earlier: np.ndarray):
        extra = (np.concatenate([shares, earlier], axis=-1) - self.means) / self.scales
        return word_sum + extra @ self.dense + self.intercept


def _logistic(z):
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35, 35)))


def screen(rows: np.ndarray, cols: np.ndarray, n_words: int, y: np.ndarray, most: int) -> np.ndarray:
    """Columns whose share among positives differs most from that among negatives, in deviations."""
    pos, neg = max(int(y.sum()), 1), max(int((1 - y).sum()), 1)
    hit = np.bincount(cols, weights=y[rows], minlength=n_words)
    total = np.bincount(cols, minlength=n_words)
    p = total / (pos + neg)
    z = (hit / pos - (total - hit) / neg) / np.sqrt(p * (1 - p) * (1 / pos + 1 / neg) + 1e-12)
    strong = np.flatnonzero((np.abs(z) > 3.5) & (total >= 3))
    return np.sort(strong[np.argsort(-np.abs(z[strong]), kind="stable")[:most]])


def fit(rows: np.ndarray, cols: np.ndarray, hashes: np.ndarray, dense: np.ndarray, y: np.ndarray, most: int, ridge: float = 1.0, steps: int = 250) -> Linear:
    """L2-penalised logistic regression by accelerated gradient steps.

    ``rows``, ``cols``: which document has which word; ``hashes``: of the columns.
    """
    n = len(y)
    if not n:
        wide = dense.shape[1]
        return Linear(hashes[:0], np.zeros(0), np.zeros(wide), -35.0, np.zeros(wide), np.ones(wide))
    means, scales = dense.mean(axis=0), dense.std(axis=0) + 1e-3
    extra = (dense - means) / scales
    chosen = screen(rows, cols, len(hashes), y, most) if 0 < y.sum() < n else np.zeros(0, dtype=np.int64)
    place = np.full(len(hashes), -1)
    place[chosen] = np.arange(len(chosen))
    c = place[cols]
    r, c = rows[c >= 0].astype(np.intp), c[c >= 0].astype(np.intp)  # as bincount takes them, 500 times below
    m = len(chosen)
    share = (y.sum() + 0.5) / (n + 1.0)
    if not 0 < y.sum() < n:
        return Linear(hashes[chosen], np.zeros(m), np.zeros(extra.shape[1]), 35.0 if y.sum() else -35.0, means, scales)
    w, d, b = np.zeros(m), np.zeros(extra.shape[1]), float(np.log(share / (1 - share)))
    # one step size per coordinate, from the diagonal of the curvature and the mean number of active coordinates
    active = 1.0 + np.bincount(r, minlength=n)
    sw = 0.25 * np.bincount(c, weights=active[r] + extra.shape[1], minlength=m) + ridge
    sd = 0.25 * (np.abs(extra) * (active[:, None] + np.abs(extra).sum(axis=1, keepdims=True))).sum(axis=0) + ridge
    sb = 0.25 * (active + np.abs(extra).sum(axis=1)).sum() + ridge
    vw, vd, vb = w.copy(), d.copy(), b
    for k in range(steps):
        z = np.bincount(r, weights=vw[c], minlength=n) + extra @ vd + vb
        g = _logistic(z) - y
        nw = vw - (np.bincount(c, weights=g[r], minlength=m) + ridge * vw) / sw
        nd = vd - (extra.T @ g + ridge * vd) / sd
        nb = vb - g.sum() / sb
        a = k / (k + 3.0)
        vw, vd, vb = nw + a * (nw - w), nd + a * (nd - d), nb + a * (nb - b)
        w, d, b = nw, nd, nb
    return Linear(hashes[chosen], w, d, b, means, scales)


@dataclass
class Chain:
    categories: tuple[str, ...]
    models: list[Linear] = field(default_factory=list)

    def probabilities(self, described: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        """One row per text, one column per category."""
        n = len(described)
        out = np.zeros((n, 0))
        if not n:
            return np.zeros((0, len(self.categories)))
        lengths = np.array([len(w) for w, _ in described])
        words = np.concatenate([w for w, _ in described]) if n else np.zeros(0, dtype=np.uint64)
        rows = np.repeat(np.arange(n), lengths)
        shares = np.stack([s for _, s in described])
        for model in self.models:
            total = np.zeros(n)
            if len(model.words):
                at = np.minimum(np.searchsorted(model.words, words), len(model.words) - 1)
                hit = model.words[at] == words
                total = np.bincount(rows[hit], weights=model.weights[at[hit]], minlength=n)
            out = np.concatenate([out, _logistic(model.logit(total, shares, out))[:, None]], axis=1)
        return out


def without_rare(words: np.ndarray, least: int = 3, bits: int = 22) -> np.ndarray:
    """Marks of the words that may stand in ``least`` texts, by counters of fixed size: most words never are screened in."""
    slot = (words >> np.uint64(64 - bits)).astype(np.int32)
    return (np.bincount(slot, minlength=1 << bits) >= least)[slot]


def train_chain(described: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, folds: np.ndarray, categories: tuple[str, ...], n_folds: int = 5, most_words: int = 2000) -> Chain:
    """``labels``: one row per document, one column per category in chain order."""
    chain = Chain(tuple(categories))
    n = len(described)
    lengths = np.array([len(w) for w, _ in described], dtype=np.int64)
    words = np.concatenate([w for w, _ in described]) if n else np.zeros(0, dtype=np.uint64)
    rows = np.repeat(np.arange(n, dtype=np.int32), lengths)
    kept = without_rare(words)
    words, rows = words[kept], rows[kept]
    hashes, texts = np.unique(words, return_counts=True)
    hashes = hashes[texts >= 3]  # what fewer documents have is never screened in
    cols = np.searchsorted(hashes, words).astype(np.int32)
    kept = hashes[np.minimum(cols, max(len(hashes) - 1, 0))] == words if len(hashes) else np.zeros(len(words), dtype=bool)
    rows, cols = rows[kept], cols[kept]
    del words, texts, kept
    shares = np.stack([s for _, s in described]) if n else np.zeros((0, SHARES))
    earlier = np.zeros((n, 0))
    for j in range(len(categories)):
        y = labels[:, j].astype(float)
        dense = np.concatenate([shares, earlier], axis=1)
        held_out = np.zeros(n)
        for f in range(n_folds) if j + 1 < len(categories) else ():
            inside, outside = folds != f, folds == f
            if not outside.any():
                continue
            number = np.cumsum(inside) - 1
            pick = inside[rows]
            model = fit(number[rows[pick]], cols[pick], hashes, dense[inside], y[inside], most_words)
            at = np.searchsorted(hashes, model.words)
            weight = np.zeros(len(hashes))
            weight[at] = model.weights
            total = np.bincount(rows, weights=weight[cols], minlength=n)
            held_out[outside] = _logistic(model.logit(total, shares, earlier))[outside]
        chain.models.append(fit(rows, cols, hashes, dense, y, most_words))
        earlier = np.concatenate([earlier, held_out[:, None]], axis=1)
    return chain


def labelled(docs: DataFrame, labels: DataFrame, columns: dict[str, str], most_labelled: int) -> tuple[list, np.ndarray, np.ndarray]:
    """Described texts, labels and id hashes of a bounded sample of labelled documents.

    ``columns``: category to the SQL condition on a row of ``labels``.
    """
    order = F.xxhash64(F.lit("fold"), F.col("labelled_id"))
    wanted = labels.select(labels["doc_id"].alias("labelled_id"), *[F.expr(c).cast("int").alias(f"is_{i}") for i, c in enumerate(columns.values())])
    wanted = wanted.where(" and ".join(f"is_{i} is not null" for i in range(len(columns)))).withColumn("turn", order)
    wanted = wanted.orderBy("turn", "labelled_id").limit(most_labelled)  # a fixed bound: it may be broadcast
    found = docs.select(docs["doc_id"], docs["text"]).join(F.broadcast(wanted), F.col("doc_id") == F.col("labelled_id"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = list(describe(batch.column("text")))
            yield pa.RecordBatch.from_arrays(
                [batch.column("turn"), *[batch.column(f"is_{i}") for i in range(len(columns))], pa.array([w.tobytes() for w, _ in got], pa.binary()), pa.array([s.tobytes() for _, s in got], pa.binary())],
                names=["turn", *[f"is_{i}" for i in range(len(columns))], "words", "shares"],
            )

    marks = ", ".join(f"is_{i} int" for i in range(len(columns)))
    # bounded by most_labelled and the length of a text
    rows = found.select("text", "turn", *[f"is_{i}" for i in range(len(columns))]).mapInArrow(run, f"turn bigint, {marks}, words binary, shares binary").toArrow()
    turns, raw = rows["turn"].to_pylist(), [x.as_buffer() for x in rows["words"]]  # views, no copies
    order = sorted(range(len(turns)), key=lambda k: (turns[k], bytes(raw[k][:64]), len(raw[k])))
    shares = rows["shares"].to_pylist()
    described = [(np.frombuffer(raw[k], "<u8"), np.frombuffer(shares[k], "<f8")) for k in order]
    marked = np.array([rows[f"is_{i}"].to_pylist() for i in range(len(columns))]).reshape(len(columns), len(order)).T[order]
    return described, marked, np.array([turns[k] for k in order], dtype=np.int64)


# The two categories of the given labels, in chain order: junk text first, then toxic text.
CATEGORIES = {"low_quality": "quality = 0", "toxic": "toxic = 1"}


def train(docs: DataFrame, labels: DataFrame, columns: dict[str, str] | None = None, most_labelled: int = 10_000, n_folds: int = 5, most_words: int = 2000) -> Chain:
    modest_batches(docs.sparkSession)
    columns = columns or CATEGORIES
    described, marked, turns = labelled(docs, labels, columns, most_labelled)
    chain = train_chain(described, marked, turns % n_folds, tuple(columns), n_folds, most_words)
    del described
    release_memory()
    return chain


def score(docs: DataFrame, chain: Chain) -> DataFrame:
    """All columns of ``docs`` and last ``probabilities`` (with a number where the name is taken), an array in chain order."""
    modest_batches(docs.sparkSession)
    name = next(x for x in ("probabilities", *(f"probabilities_{k}" for k in range(len(docs.columns) + 1))) if x not in docs.columns)
    held = docs.sparkSession.sparkContext.broadcast(chain)
    schema = docs.schema
    text_at = schema.fieldNames().index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = held.value.probabilities(list(describe(batch.column(text_at))))
            flat = pa.array(p.reshape(-1))
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, p.size + 1, p.shape[1]), pa.int32()), flat) if len(p) else pa.array([], pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([*batch.columns, lists], names=[*batch.schema.names, name])

    out = T.StructType([*schema.fields, T.StructField(name, T.ArrayType(T.DoubleType()))])
    return docs.mapInArrow(releasing(run), out)


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.35, **options) -> DataFrame:
    """doc_id, one probability per category, and ``is_toxic`` (the last category)."""
    columns = options.get("columns") or CATEGORIES
    chain = train(docs, labels, **options)
    scored = score(docs.select(docs["doc_id"], docs["text"]), chain)
    p = [F.round(F.col("probabilities")[i], 6).alias(f"p_{c}") for i, c in enumerate(columns)]
    return scored.select("doc_id", *p, (F.col("probabilities")[len(columns) - 1] >= threshold).alias("is_toxic"))


def without_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.35, **options) -> DataFrame:
    """The documents that the chain does not reject, with their columns."""
    columns = options.get("columns") or CATEGORIES
    chain = train(docs, labels, **options)
    held = docs.sparkSession.sparkContext.broadcast(chain)
    schema = docs.schema
    text_at = schema.fieldNames().index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = held.value.probabilities(list(describe(batch.column(text_at))))
            yield batch.filter(pa.array(p[:, len(columns) - 1] < threshold))

    return docs.mapInArrow(releasing(run), schema)
