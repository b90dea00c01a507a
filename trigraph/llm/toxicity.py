"""Toxicity: a linear-chain conditional random field tags toxic tokens; its marginals make scores and offending offsets."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import common

#: Bounds of the training sample: toxic and clean labelled rows each; of their sequences with a weighed feature, how many of
#: toxic and of clean rows each; features that the chain weighs.
SAMPLE, SEQUENCES, FEATURES = 2_000, 10_000, 20_000
#: Tokens of a training sequence.
LENGTH = 40
RUN = re.compile(r"\S+")
_CORE = re.compile(r"[^\W\d_]+")


def features(run: str) -> list[str]:
    """Features of one token (a lower-cased run between white space): its letters, and their first three to six."""
    core = "".join(_CORE.findall(run))
    return [core, *(f"{core[:n]}*" for n in range(3, min(7, len(core))))] if core else []


@dataclass
class Crf:
    """Weights of a two-state chain, clean (0) and toxic (1), clean-to-clean being 0; tokens without a known feature are neutral."""

    weights: dict[str, float]
    bias: float
    enter: float
    leave: float
    stay: float
    slope: float = 1.0
    shift: float = 0.0

    def __post_init__(self):
        self.seen = common.Memo({})
        step = np.exp(np.array([[0.0, self.enter + self.bias], [self.leave, self.stay + self.bias]]))
        self.powers = [(step / step.max(), np.log(step.max()))]
        for _ in range(40):
            m, s = self.powers[-1]
            square = m @ m
            top = square.max()
            self.powers.append((square / top, 2 * s + np.log(top)))

    def emission(self, run: str) -> float | None:
        """What the token adds to the toxic state beside the bias; None for a neutral one."""
        found = [self.weights[f] for f in features(run) if f in self.weights]
        return sum(found) if found else None

    def __getstate__(self) -> dict:
        """What a worker is sent: the model, not the words seen so far."""
        return {k: v for k, v in self.__dict__.items() if k != "seen"}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        self.seen = common.Memo({})

    def emissions(self, runs: list[str], first: int = 0) -> list[tuple[int, float]]:
        """Numbers, from `first` on, and emissions of the tokens that aren't neutral."""
        known = self.seen.known
        self.seen.add({run: self.emission(run) for run in set(runs).difference(known)})
        found = [(k, e) for k, e in enumerate(map(known.__getitem__, runs), first) if e is not None]
        self.seen.settle()
        return found

    def gap(self, vector: np.ndarray, n: int, turned: bool = False) -> np.ndarray:
        """The state vector carried over n neutral tokens, scaled to sum 1."""
        bit = 0
        while n:
            if n & 1:
                m = self.powers[bit][0]
                vector = vector @ (m.T if turned else m)
                vector = vector / vector.sum()
            n >>= 1
            bit += 1
        return vector

    def marginals(self, marked: list[tuple[int, float]], length: int) -> np.ndarray:
        """Forward-backward: the chance of the toxic state at each marked token of a text of that many tokens.

        Runs of neutral tokens between them are powers of one matrix, so the cost grows with the marked tokens only."""
        step = self.powers[0][0]
        lift = [np.array([1.0, np.exp(min(e, 50.0))]) for _, e in marked]
        forward, vector, at = [], np.array([1.0, 0.0]), -1
        for (k, _), up in zip(marked, lift, strict=True):
            vector = self.gap(vector, k - at - 1) @ step * up
            vector = vector / vector.sum()
            forward.append(vector)
            at = k
        back, vector, at = [], np.array([1.0, 1.0]), length
        for (k, _), up in zip(reversed(marked), reversed(lift), strict=True):
            vector = self.gap(vector, at - k - 1, turned=True)
            back.append(vector)
            vector = step @ (vector * up)
            vector = vector / vector.sum()
            at = k
        both = np.array(forward) * np.array(back[::-1])
        return both[:, 1] / both.sum(1)

    def read(self, text: str) -> tuple[int, list[tuple[int, float]], list[str]]:
        """The number of tokens, the marked ones with their emissions, and their words; a long text goes part by part."""
        n, marked, words = 0, [], []
        for part in common.parts(text):
            runs = part.lower().split()
            found = self.emissions(runs, n)
            words += [runs[k - n] for k, _ in found]
            marked += found
            n += len(runs)
        return n, marked, words

    def raw(self, text: str) -> tuple[float, list[int], np.ndarray]:
        """Log-odds that any marked word is toxic, each word by its largest marginal, and the marked tokens with their marginals.

        A word that comes again adds nothing, so that length and repetition alone make no text toxic."""
        n, marked, words = self.read(text)
        if not marked:
            return -12.0, [], np.empty(0)
        p = self.marginals(marked, n)
        most: dict[str, float] = {}
        for word, x in zip(words, p, strict=True):
            most[word] = max(x, most.get(word, 0.0))
        none = np.log1p(-np.clip([*most.values()], 0, 1 - 1e-6)).sum()
        return float(np.clip(np.log(-np.expm1(min(none, -1e-9))) - none, -12, 12)), [k for k, _ in marked], p

    def score(self, log_odds: float) -> float:
        return float(1 / (1 + np.exp(-(self.slope * log_odds + self.shift))))


def features_of(text: str) -> set[str]:
    """The features that a text's tokens have."""
    return {f for part in common.parts(text) for run in set(part.lower().split()) for f in features(run)}


def feature_counts(sample: DataFrame) -> DataFrame:
    """feature, clean, toxic: the documents of either label that have it, from doc_id, toxic, text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.pieces(batch):
                counts = Counter(), Counter()
                for text, y in zip(part["text"].to_pylist(), part["toxic"].to_pylist(), strict=True):
                    counts[int(y)].update(features_of(text))
                names = sorted({*counts[0], *counts[1]})
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), *[pa.array([c[f] for f in names], pa.int64()) for c in counts]], names=["feature", "clean", "toxic"])

    return sample.select("text", "toxic").mapInArrow(run, "feature string, clean long, toxic long").groupBy("feature").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))


def markers(counts: DataFrame, clean: int, toxic: int, least: int = 4, ratio: float = 20.0) -> tuple[set[str], list[str]]:
    """Features that mark toxic documents, and the wider list that the chain may weigh, FEATURES at most.

    A feature marks if at least `least` toxic documents have it and it is `ratio` times as frequent in them as in clean ones."""
    odds = (F.col("toxic") / max(1, toxic)) / ((F.col("clean") + 0.5) / max(1, clean))
    found = counts.where(F.col("toxic") >= least).withColumn("odds", odds).where("odds >= 3").orderBy(F.desc("odds"), "feature").limit(FEATURES).collect()
    return {r["feature"] for r in found if r["odds"] >= ratio}, sorted(r["feature"] for r in found)


def sequences(sample: DataFrame, marking: set[str], names: list[str]) -> DataFrame:
    """The sample's texts cut into sequences of LENGTH tokens: doc_id, toxic, place, length, truth (a byte per token), own
    (the weighed features of each token, as numbers), n. Sequences without any are counted only: n of each length, own null."""
    number, marks = {f: k for k, f in enumerate(names)}, marking

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("toxic", pa.int32()), ("place", pa.int64()), ("length", pa.int32()), ("truth", pa.binary()), ("own", pa.list_(pa.list_(pa.int32()))), ("n", pa.int64())])
        for batch in batches:
            for part in common.pieces(batch):
                out, rest = [], Counter()
                for doc_id, text, y in zip(*(part[c].to_pylist() for c in ("doc_id", "text", "toxic")), strict=True):
                    place, held = 0, []
                    for piece in common.parts(text):
                        held += [(run, [number[f] for f in features(run) if f in number]) for run in piece.lower().split()]
                        whole = len(held) - len(held) % LENGTH
                        place = _sequences(held[:whole], place, doc_id, y, marks, out, rest)
                        held = held[whole:]
                    _sequences(held, place, doc_id, y, marks, out, rest)
                out += [(0, 0, 0, length, b"", None, n) for length, n in rest.items()]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    return sample.select("doc_id", "text", "toxic").mapInArrow(run, "doc_id long, toxic int, place long, length int, truth binary, own array<array<int>>, n long")


def _sequences(held: list, place: int, doc_id: int, y: int, marks: set[str], out: list, rest: Counter) -> int:
    """Adds the sequences of a piece of a text to out, or to the counts of rest; gives the number of the next."""
    for at in range(0, len(held), LENGTH):
        part = held[at : at + LENGTH]
        if any(own for _, own in part):
            truth = bytes(bool(y) and any(f in marks for f in features(run)) for run, _ in part)
            out.append((doc_id, int(y), place, len(part), truth, [own for _, own in part], 1))
        else:
            rest[len(part)] += 1
        place += 1
    return place


def fit_sample(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Crf | None:
    """The chain, fitted to tokens that markers() labels in toxic documents, then calibrated on the documents' labels.

    Fits on at most `sample` toxic and as many clean labelled rows outside the held-out fold, chosen by a hash of doc_id. Their
    texts stay in Spark; the driver gets FEATURES features at most, SEQUENCES sequences of either label at most (drawn by a
    hash of doc_id and place), counts of the others, and a number for each row of the sample. None if there are no such rows."""
    common.ready(docs.sparkSession)
    given = labels.where("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("toxic").cast("int").alias("toxic")).where(~held_out())
    draw = F.xxhash64(F.lit(9), "doc_id")
    some = [given.where(F.col("toxic") == y).orderBy(draw, "doc_id").limit(sample) for y in (0, 1)]
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), common.whole_text().alias("text"))
    rows = common.cut(texts.join(F.broadcast(some[0].union(some[1])), "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text")))
    sizes = {r["toxic"]: r["count"] for r in rows.groupBy("toxic").count().collect()}
    if not sizes:
        return None
    marking, names = markers(feature_counts(rows), sizes.get(0, 0), sizes.get(1, 0))
    crf = Crf({}, -8.0, 0.0, 0.0, 0.0)
    if names:
        found = common.cut(sequences(rows, marking, names))
        drawn = [found.where((F.col("toxic") == y) & F.col("own").isNotNull()).orderBy(F.xxhash64(F.lit(11), "doc_id", "place"), "doc_id", "place").limit(SEQUENCES).collect() for y in (0, 1)]
        rest = {r["length"]: r["n"] for r in found.where("own is null").groupBy("length").agg(F.sum("n").alias("n")).collect()}
        less = min(1.0, SEQUENCES / max(1, sum(rest.values())))
        every = [(np.frombuffer(r["truth"], np.uint8).astype(float), r["own"], 1.0) for part in drawn for r in part]
        every += [(np.zeros(length), [], n * less) for length, n in sorted(rest.items())]
        crf = _fit(every, names) if any(map(len, drawn)) else crf
    odds = log_odds(rows, crf)
    crf.slope, crf.shift = _platt(odds[:, 1], odds[:, 0])
    return crf


def log_odds(sample: DataFrame, model: Crf) -> np.ndarray:
    """toxic and the model's log-odds of each row of the sample, in the order of doc_id."""
    sent = sample.sparkSession.sparkContext.broadcast(model)

    def work(batch: pa.RecordBatch) -> dict:
        return {"doc_id": batch["doc_id"], "toxic": batch["toxic"], "odds": [sent.value.raw(t)[0] for t in batch["text"].to_pylist()]}

    schema = pa.schema([("doc_id", pa.int64()), ("toxic", pa.int32()), ("odds", pa.float64())])
    found = sample.select("doc_id", "toxic", "text").mapInArrow(common.by_chunks(lambda: work, schema), "doc_id long, toxic int, odds double").toPandas()
    return found.sort_values("doc_id")[["toxic", "odds"]].to_numpy(float)


def _fit(every: list, names: list[str], steps: int = 80) -> Crf:
    """The weights that make the weighted sequences (truth, features of each token, weight) likeliest, by gradient steps."""
    n = len(every)
    weight = np.array([w for _, _, w in every])
    mask, truth = np.zeros((LENGTH, n), bool), np.zeros((LENGTH, n))
    cells: list[tuple[int, int, int]] = []
    for s, (y, own, _) in enumerate(every):
        mask[: len(y), s], truth[: len(y), s] = True, y
        cells += [(f, t, s) for t, fs in enumerate(own) for f in fs]
    which, when, where = (np.array(x, np.int64) for x in zip(*cells, strict=True))
    w, chain = np.zeros(len(names)), np.array([-3.0, 0.0, 0.0, 0.0])  # bias, enter, leave, stay
    m1, m2 = np.zeros(len(w) + 4), np.zeros(len(w) + 4)
    moved = np.stack([truth[1:] * (1 - truth[:-1]), (1 - truth[1:]) * truth[:-1], truth[1:] * truth[:-1]]) * mask[1:]
    empirical = np.array([(truth * mask * weight).sum(), *(moved * weight).sum((1, 2))])
    empirical[1] += (truth[0] * weight).sum()  # a sequence begins as if after a clean token
    for k in range(1, steps + 1):
        e = np.full((LENGTH, n), chain[0])
        np.add.at(e, (when, where), w[which])
        up = np.exp(np.clip(e, -40, 40))
        a = np.exp(np.array([[0.0, chain[1]], [chain[2], chain[3]]]))
        f = np.zeros((LENGTH, 2, n))
        f[0] = np.stack([np.ones(n), a[0, 1] * up[0]])
        f[0] /= f[0].sum(0)
        for t in range(1, LENGTH):
            new = np.stack([f[t - 1, 0] * a[0, 0] + f[t - 1, 1] * a[1, 0], (f[t - 1, 0] * a[0, 1] + f[t - 1, 1] * a[1, 1]) * up[t]])
            f[t] = np.where(mask[t], new / new.sum(0), f[t - 1])
        b = np.ones((2, n))
        p, pairs = np.zeros((LENGTH, n)), np.zeros(4)
        for t in range(LENGTH - 1, -1, -1):
            both = f[t] * b
            p[t] = both[1] / both.sum(0) * mask[t]
            if t:
                ahead = np.stack([b[0], b[1] * up[t]])
                joint = f[t - 1][:, None, :] * a[:, :, None] * ahead[None, :, :]
                joint = joint / joint.sum((0, 1)) * mask[t]
                pairs += (joint * weight).sum(2).ravel()
                new = np.stack([a[0, 0] * ahead[0] + a[0, 1] * ahead[1], a[1, 0] * ahead[0] + a[1, 1] * ahead[1]])
                b = np.where(mask[t], new / new.sum(0), b)
        expected = np.array([(p * weight).sum(), pairs[1] + (p[0] * weight).sum(), pairs[2], pairs[3]])
        gradient = np.append(np.bincount(which, (truth[when, where] - p[when, where]) * weight[where], len(w)), empirical - expected) - 0.5 * np.append(w, chain * 0.1)
        m1, m2 = 0.9 * m1 + 0.1 * gradient, 0.99 * m2 + 0.01 * gradient**2
        move = 0.25 * (m1 / (1 - 0.9**k)) / (np.sqrt(m2 / (1 - 0.99**k)) + 1e-8)
        w, chain = w + move[:-4], chain + move[-4:]
    return Crf({f: float(x) for f, x in zip(names, w, strict=True)}, *map(float, chain))


def _platt(found: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    a, b = 0.5, 0.0
    target = np.where(y > 0, (y.sum() + 1) / (y.sum() + 2), 1 / (len(y) - y.sum() + 2))
    for _ in range(200):
        p = 1 / (1 + np.exp(-(a * found + b)))
        w = np.maximum(p * (1 - p), 1e-6)
        h = np.array([[(w * found * found).sum() + 1e-3, (w * found).sum()], [(w * found).sum(), w.sum() + 1e-3]])
        step = np.linalg.solve(h, [((p - target) * found).sum(), (p - target).sum()])
        a, b = a - np.clip(step[0], -0.5, 0.5), b - np.clip(step[1], -0.5, 0.5)
    return float(max(a, 0.05)), float(b)


def held_out():
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0


def tag(docs: DataFrame, model: Crf | None) -> DataFrame:
    """doc_id, score, spans (start, end in code points, marginal) of every whole text; spans are the tokens more likely toxic than not.

    One narrow pass; a text of any length is read whole, part by part. Null and empty texts have no spans and the score of a text without any marked token. Without a model
    every score is 0. Repeated rows come out repeated, an empty table gives no rows, other columns are ignored."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        crf = sent.value

        def work(batch: pa.RecordBatch) -> dict:
            scores, spans = [], []
            for text in batch["text"].to_pylist():
                if crf is None:
                    scores.append(0.0)
                    spans.append([])
                    continue
                found, marked, p = crf.raw(text)
                scores.append(crf.score(found))
                toxic = {k: float(x) for k, x in zip(marked, p, strict=True) if x >= 0.5}
                spans.append([{"start": m.start(), "end": m.end(), "marginal": toxic[k]} for k, m in enumerate(RUN.finditer(text)) if k in toxic] if toxic else [])
            return {"doc_id": batch["doc_id"], "score": scores, "spans": spans}

        return work

    span = pa.struct([("start", pa.int32()), ("end", pa.int32()), ("marginal", pa.float64())])
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("spans", pa.list_(span))])
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), common.whole_text().alias("text"))
    return rows.mapInArrow(common.by_chunks(make, schema), "doc_id long, score double, spans array<struct<start: int, end: int, marginal: double>>")


def op9_crf_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    found = tag(docs, fit_sample(docs, common.table(spark, sf_dir, "labels")))
    return found.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("spans").alias("n_spans"), "spans")
