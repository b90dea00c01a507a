"""Quality classifier by co-training: a text-content and a page-metadata classifier teach each other."""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from trigraph.llm import common

#: Bound of the labelled rows that the classifiers are fitted on; rounds of exchange, passes over the unlabelled rows in each.
LABELLED, ROUNDS, PASSES = 4_000, 3, 6
#: How sure a teacher is of the rows that it labels.
SURE = 0.95
#: Dimensions of the hashed byte pairs, and of the hashed source, language and both together.
PAIRS, NAMES = 512, 64
_PAIR_SLOT = (common.mixed(np.arange(1 << 16, dtype=np.uint64)) % np.uint64(PAIRS)).astype(np.uint16)
#: Byte classes: lower case and others 0, capitals 1, digits 2, white space 3, stops and commas 4, other ASCII signs 5.
_KIND = np.zeros(256, np.uint8)
_KIND[33:127] = 5
_KIND[97:123] = 0
_KIND[65:91] = 1
_KIND[48:58] = 2
_KIND[[ord(c) for c in common.SPACES]] = 3
_KIND[[ord(c) for c in ".,;:'-"]] = 4


def content_view(text: bytes) -> np.ndarray:
    """What the text says, on its bytes: shares of hashed byte pairs, their entropy, the shares of distinct words, of the most
    frequent one and of distinct lines, lines' mean length, and the shares of capitals, digits, blanks and signs."""
    data = np.frombuffer(text, np.uint8)
    out = np.zeros(PAIRS + 11, np.float32)
    n = len(data)
    if n:
        slots, kinds = np.zeros(PAIRS), np.zeros(6)
        for at in range(0, n, common.PART):
            part = data[at : at + common.PART + 1]
            slots += np.bincount(_PAIR_SLOT[part[:-1].astype(np.uint16) << np.uint16(8) | part[1:]], minlength=PAIRS)
            kinds += np.bincount(_KIND[part[: common.PART]], minlength=6)
        share = slots / max(1, n - 1)
        out[:PAIRS] = np.sqrt(share)
        some = share[share > 0]
        lines = text.split(b"\n")
        out[PAIRS] = -(some * np.log(some)).sum()
        out[PAIRS + 3 :] = [len(set(lines)) / len(lines), np.log1p(n / len(lines)), np.log1p(len(lines)), *np.sqrt(kinds[1:] / n)]
    _, words = common.word_hashes(data)
    if len(words):
        out[PAIRS + 1] = len(np.unique(words)) / len(words)
        out[PAIRS + 2] = np.log1p(np.bincount((words % np.uint64(4096)).astype(np.int64)).max() / len(words) * 100)
    return out


def metadata_view(lang, source, length) -> np.ndarray:
    """What is known of the page without its text: language, source and both together (hashed), and its recorded length."""
    out = np.zeros(3 * NAMES + 2, np.float32)
    for k, name in enumerate((lang, source, f"{lang}\0{source}")):
        out[k * NAMES + zlib.crc32(str(name).encode()) % NAMES] = 1
    out[3 * NAMES :] = [length is None, np.log1p(max(0, length or 0))]
    return out


#: Weight of the squared norm in the loss.
RIDGE = 1e-3


@dataclass
class Linear:
    """A logistic classifier on standardised features, with Platt's two calibration numbers."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    bias: float
    slope: float = 1.0
    shift: float = 0.0

    def margin(self, x: np.ndarray) -> np.ndarray:
        return ((x - self.mean) / self.scale) @ self.weights + self.bias

    def logit(self, x: np.ndarray) -> np.ndarray:
        return self.slope * self.margin(x) + self.shift


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def fit(x: np.ndarray, y: np.ndarray, mean: np.ndarray, scale: np.ndarray, steps: int = 150, ridge: float = RIDGE) -> Linear:
    """Accelerated gradient descent on the regularised log-loss, classes weighed alike."""
    z = ((x - mean) / scale).astype(np.float32)
    share = np.clip(y.mean(), 1e-3, 1 - 1e-3)
    cost = (np.where(y > 0, 0.5 / share, 0.5 / (1 - share)) / len(y)).astype(np.float32)
    probe = np.ones(z.shape[1], np.float32)
    for _ in range(20):  # the largest curvature, by power iteration
        probe = z.T @ (cost * (z @ probe)) + 1e-12
        top = float(np.linalg.norm(probe))
        probe /= top
    rate = 4.0 / max(1.0, 1.2 * top)
    w, before, bias, bias_before = np.zeros(z.shape[1]), np.zeros(z.shape[1]), 0.0, 0.0
    for k in range(steps):
        ahead, ahead_bias = w + k / (k + 3) * (w - before), bias + k / (k + 3) * (bias - bias_before)
        gap = cost * (sigmoid(z @ ahead + ahead_bias) - y)
        before, bias_before = w, bias
        w, bias = ahead - rate * (z.T @ gap + ridge * ahead), ahead_bias - rate * gap.sum()
    return Linear(mean, scale, w, float(bias))


def calibrated(model: Linear, x: np.ndarray, y: np.ndarray) -> Linear:
    """Platt scaling on held-out rows; targets are drawn in from 0 and 1 by the counts."""
    m = model.margin(x)
    high, low = (y.sum() + 1) / (y.sum() + 2), 1 / (len(y) - y.sum() + 2)
    target = np.where(y > 0, high, low)
    a, b = 1.0, 0.0
    for _ in range(100):
        p = sigmoid(a * m + b)
        w = np.maximum(p * (1 - p), 1e-9)
        h = np.array([[(w * m * m).sum() + 1e-6, (w * m).sum()], [(w * m).sum(), w.sum() + 1e-6]])
        step = np.linalg.solve(h, [((p - target) * m).sum(), (p - target).sum()])
        a, b = a - np.clip(step[0], -1, 1), b - np.clip(step[1], -1, 1)
        if np.abs(step).max() < 1e-6:
            break
    model.slope, model.shift = float(max(a, 1e-3)), float(b)
    return model


@dataclass
class Sums:
    """Of rows with (pseudo-)labels, by class: their number, log-loss, its gradient by the standardised features and the bias."""

    number: np.ndarray
    loss: np.ndarray
    gradient: np.ndarray

    @classmethod
    def of(cls, model: Linear, x: np.ndarray, y: np.ndarray) -> Sums:
        out = cls(np.zeros(2), np.zeros(2), np.zeros((2, x.shape[1] + 1)))
        z = (x - model.mean) / model.scale
        margin = z @ model.weights + model.bias
        for label in (0, 1):
            of = y == label
            gap = sigmoid(margin[of]) - label
            out.number[label] = of.sum()
            out.loss[label] = np.logaddexp(0, margin[of] * (1 - 2 * label)).sum()
            out.gradient[label] = np.append(gap @ z[of], gap.sum())
        return out

    def packed(self) -> np.ndarray:
        return np.concatenate([self.number, self.loss, self.gradient.ravel()])

    @classmethod
    def unpacked(cls, flat: np.ndarray) -> Sums:
        return cls(flat[:2], flat[2:4], flat[4:].reshape(2, -1))

    def balanced(self) -> tuple[float, np.ndarray]:
        """Loss and gradient a row, classes weighed alike."""
        share = 0.5 / np.maximum(self.number, 1)
        return float(share @ self.loss), share @ self.gradient


def descend(value: Callable[[np.ndarray], tuple[float, np.ndarray]], w: np.ndarray, passes: int) -> np.ndarray:
    """Quasi-Newton descent with limited memory; each call of value is one pass, steps that don't help are shortened."""
    loss, slope = value(w)
    steps: list[tuple[np.ndarray, np.ndarray]] = []
    size = 0.1
    for _ in range(passes - 1):
        way, found = slope.copy(), []
        for s, y in reversed(steps):
            found.append(s @ way / (s @ y))
            way -= found[-1] * y
        if steps:
            way *= steps[-1][0] @ steps[-1][1] / (steps[-1][1] @ steps[-1][1])
        for (s, y), a in zip(steps, reversed(found), strict=True):
            way += s * (a - y @ way / (s @ y))
        ahead = w - size * way
        new_loss, new_slope = value(ahead)
        if new_loss > loss - 1e-4 * size * (slope @ way):
            size *= 0.25
            continue
        if (ahead - w) @ (new_slope - slope) > 1e-12:
            steps.append((ahead - w, new_slope - slope))
            size = 1.0
        w, loss, slope = ahead, new_loss, new_slope
    return w


@dataclass
class Classifier:
    """Both views' calibrated classifiers, and the log-odds of quality 1 among the rows that they were calibrated on."""

    views: list[Linear]
    prior: float

    def score(self, views: list[np.ndarray]) -> np.ndarray:
        """The probability of quality 1 if the views are independent given the label: their log-odds add up, the prior counts once."""
        return sigmoid(sum(m.logit(v) for m, v in zip(self.views, views, strict=True)) - self.prior)


def _summed(pool: DataFrame, work: Callable[[list[np.ndarray]], np.ndarray]) -> np.ndarray | None:
    """The sum over all rows of pool of what work makes of a batch's views; None without rows.

    Each task adds up its own rows, then Spark the tasks' sums, in decimals: the order does not matter."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = 0.0
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                part = batch.slice(at, 2048)
                total = total + work([np.frombuffer(b"".join(part[v].to_pylist()), np.float16).reshape(-1, n).astype(np.float32) for v, n in WIDTH.items()])
        if isinstance(total, np.ndarray):
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total), dtype=np.int32)), pa.array(total)], names=["slot", "value"])

    parts = pool.select(*WIDTH).mapInArrow(run, "slot int, value double")
    found = parts.groupBy("slot").agg(F.sum(F.col("value").cast("decimal(38,12)")).cast("double").alias("value")).toPandas()
    return found.sort_values("slot")["value"].to_numpy(float) if len(found) else None


def taught(models: list[Linear], pupils: list[Linear], views: list[np.ndarray]) -> list[Sums]:
    """For each pupil, the sums of the rows that the other view's model is sure of, under that model's labels."""
    out = []
    for pupil, view in enumerate(views):
        margin = models[1 - pupil].margin(views[1 - pupil])
        sure = np.maximum(sigmoid(margin), sigmoid(-margin)) >= SURE
        out.append(Sums.of(pupils[pupil], view[sure], (margin[sure] > 0).astype(int)))
    return out


def co_train(views: list[np.ndarray], labels: np.ndarray, pool: DataFrame, rounds: int = ROUNDS) -> Classifier:
    """Both views' classifiers: each round, all rows of the pool that one is sure of are examples for the other, under its labels.

    The examples with a label and those of the pool weigh alike in sum. Every fifth labelled row is held out for the
    calibration. With one class only, scores are that class's."""
    fold = np.arange(len(labels)) % 5 == 4 if len(labels) >= 20 else np.zeros(len(labels), bool)
    known = [(v[~fold], labels[~fold]) for v in views]
    ends = np.cumsum([v.shape[1] for v in views])
    moments = lambda parts: np.concatenate([[len(parts[0])], *[v.sum(0, dtype=float) for v in parts], *[np.square(v, dtype=float).sum(0) for v in parts]])
    every = _summed(pool, moments)
    total = moments([v for v, _ in known]) + (0 if every is None else every)
    mean, square = np.split(total[1:] / total[0], 2)
    scale = np.sqrt(np.maximum(square - mean**2, 0)) + 1e-3
    models = [fit(*k, *m) for k, *m in zip(known, np.split(mean, ends[:1]), np.split(scale, ends[:1]), strict=True)]
    cuts = [ends[0] + 1]

    def at(flat: np.ndarray) -> list[Linear]:
        return [replace(m, weights=w[:-1], bias=float(w[-1])) for m, w in zip(models, np.split(flat, cuts), strict=True)]

    for _ in range(rounds if every is not None else 0):
        teachers = models

        def value(flat: np.ndarray) -> tuple[float, np.ndarray]:
            pupils = at(flat)
            flown = _summed(pool, lambda parts: np.concatenate([t.packed() for t in taught(teachers, pupils, parts)]))
            loss, slope = 0.0, []
            for pupil, (x, y), sums in zip(pupils, known, np.split(flown, [2 * ends[0] + 6]), strict=True):
                pseudo = Sums.unpacked(sums)
                shares = [(1.0, Sums.of(pupil, x, y))] if not pseudo.number.any() else [(0.5, Sums.of(pupil, x, y)), (0.5, pseudo)]
                loss += sum(s * b.balanced()[0] for s, b in shares) + RIDGE / 2 * (pupil.weights @ pupil.weights)
                slope.append(sum(s * b.balanced()[1] for s, b in shares) + RIDGE * np.append(pupil.weights, 0.0))
            return loss, np.concatenate(slope)

        models = at(descend(value, np.concatenate([np.append(m.weights, m.bias) for m in models]), PASSES))
    held = fold if fold.any() and len(set(labels[fold])) == 2 else np.ones(len(labels), bool)
    good, bad = labels[held].sum() + 1, (1 - labels[held]).sum() + 1
    return Classifier([calibrated(m, v[held], labels[held]) for m, v in zip(models, views, strict=True)], float(np.log(good / bad)))


_VIEWS = "content binary, metadata binary"


#: Numbers of each view.
WIDTH = {"content": PAIRS + 11, "metadata": 3 * NAMES + 2}
#: The columns that the views are made of.
READ = ("text", "lang", "source", "n_chars")


def _views(batch: pa.RecordBatch, names: Sequence[str] = READ) -> tuple[list[np.ndarray], list[np.ndarray]]:
    texts, *tags = (batch[c].to_pylist() for c in names)
    return [content_view((t or "").encode("utf-8")) for t in texts], [metadata_view(*x) for x in zip(*tags, strict=True)]


def _with_views(rows: DataFrame, extra: list[tuple[str, pa.DataType]], ddl: str) -> DataFrame:
    """The extra columns and both views as bytes, in half precision."""
    schema = pa.schema([*extra, ("content", pa.binary()), ("metadata", pa.binary())])

    def work(batch: pa.RecordBatch) -> dict:
        views = ([x.astype(np.float16).tobytes() for x in v] for v in _views(batch))
        return {name: batch[name] for name, _ in extra} | dict(zip(WIDTH, views, strict=True))

    return rows.mapInArrow(common.by_chunks(lambda: work, schema), ", ".join(filter(None, (ddl, _VIEWS))))


def _columns(docs: DataFrame) -> list[Column]:
    """text, lang, source, n_chars of docs; a column that docs lacks is null."""
    return [(F.col(c) if c in docs.columns else F.lit(None)).cast("long" if c == "n_chars" else "string").alias(c) for c in READ]


def train(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, unlabelled: int | None = None, rounds: int = ROUNDS) -> Classifier | None:
    """The two classifiers, fitted on at most `labelled` rows with a label, chosen by a hash of doc_id, and on all other rows.

    With `unlabelled`, only so many other doc_ids are used. The labelled sample's feature vectors reach the driver; the other
    rows' stay on the executors' disks and come back as sums. None if no document has a label."""
    common.ready(docs.sparkSession)
    draw = F.xxhash64(F.lit(7), "doc_id")
    given = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("quality").cast("int").alias("label"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), *_columns(docs))
    some = given.orderBy(draw, "doc_id").limit(labelled)
    known = _with_views(rows.join(F.broadcast(some), "doc_id"), [("doc_id", pa.int64()), ("label", pa.int32())], "doc_id long, label int").toPandas()
    known = known.assign(first=known["content"].map(bytes)).sort_values(["doc_id", "first"]).drop_duplicates("doc_id").reset_index(drop=True)
    if not len(known):
        return None
    others = rows.join(F.broadcast(some.select("doc_id")), "doc_id", "left_anti")
    if unlabelled is not None:
        ids = others.select("doc_id").where("doc_id is not null").distinct().orderBy(F.xxhash64(F.lit(8), "doc_id"), "doc_id").limit(unlabelled)
        others = others.join(F.broadcast(ids), "doc_id", "left_semi")
    views = [np.frombuffer(b"".join(map(bytes, known[v])), np.float16).reshape(-1, n).astype(np.float32) for v, n in WIDTH.items()]
    pool = _with_views(others, [], "").persist(StorageLevel.DISK_ONLY)
    try:
        return co_train(views, known["label"].to_numpy(float), pool, rounds)
    finally:
        pool.unpersist(blocking=True)


def classify(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """All rows and columns of docs, then the probability of quality 1, from whole texts in one narrow pass.

    The new column is the last; it is named quality_score, with underscores before where docs has such a column. Null texts
    count as empty, null or missing lang, source and n_chars are values of their own. Without any label every score is 0.5.
    Repeated rows come out repeated, an empty table gives no rows; a text of any length is read whole."""
    model = train(docs, labels, **options)
    name = common.fresh(docs, "quality_score")[0]
    return scored(docs, model, name)


def scored(docs: DataFrame, model: Classifier | None, name: str) -> DataFrame:
    """All rows and columns of docs and the model's score, under that name."""
    own = dict(zip(READ, common.fresh(docs, *(f"own_{c}" for c in READ)), strict=True))
    rows = docs.withColumns({own[c]: col for c, col in zip(READ, _columns(docs), strict=True) if c != "text" or "text" not in docs.columns or dict(docs.dtypes)["text"] != "string"})
    read, columns = [own[c] if own[c] in rows.columns else c for c in READ], docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.pieces(batch):
                found = np.full(part.num_rows, 0.5)
                if model is not None and part.num_rows:
                    found = model.score([np.stack(v) for v in _views(part, read)])
                yield pa.RecordBatch.from_arrays([*part.select(columns).columns, pa.array(found, pa.float64())], names=[*columns, name])

    return rows.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def op2_quality_co_training(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, score, predicted (1 if score >= 0.5) of every document."""
    docs = common.table(spark, sf_dir, "documents").select("doc_id", *READ)
    model = train(docs, common.table(spark, sf_dir, "labels"))
    found = scored(docs, model, "score")
    return found.select(F.col("doc_id").cast("long"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
