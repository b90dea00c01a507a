"""Document fingerprints: a Merkle tree over pieces of words, paragraphs and sections.

The fingerprint is a string ``root.section;section;...``, each section ``digest:paragraph,paragraph,...``, each paragraph
``digest`` and the 4-letter codes of its pieces; with ``~`` for the first point, the pieces are single words (short texts).
Roots test equality; where they differ, the walk goes down only into sections and paragraphs whose digests differ, and the
codes of the pieces locate the edit within them."""

from __future__ import annotations

import base64
import hashlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import common

#: One word in PIECE ends a piece, one paragraph in SECTION a section, by their hashes: edits move no cut far away. Texts of up
#: to FINE words keep a code for each word.
PIECE, SECTION, FINE = 4, 8, 160
_DIGEST, _CODE = 8, 4
SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, edited_paragraphs array<int>"


def _hash(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=16).digest()


class Tree:
    """A text's tree: root (32 hex digits), digests of its sections and paragraphs, codes of its words and pieces.

    words and pieces are pairs of arrays: 24-bit codes, and the paragraph of each; words is None for texts of more than FINE."""

    __slots__ = ("root", "sections", "paragraphs", "section_of", "words", "pieces")

    def __init__(self, root: str, sections: list[bytes], paragraphs: list[bytes], section_of: list[int], codes: np.ndarray, owner: np.ndarray, fine: bool):
        self.root, self.sections, self.paragraphs, self.section_of = root, sections, paragraphs, section_of
        self.words, self.pieces = ((codes, owner), _pieces(codes, owner)) if fine else (None, (codes, owner))

    @classmethod
    def of(cls, text: str) -> Tree:
        raw = text.encode("utf-8")
        lines = [x + b"\n" for x in raw.split(b"\n")]
        lines[-1] = lines[-1][:-1]  # the last has no line feed
        if not lines[-1]:
            lines.pop()
        digests = [_hash(x) for x in lines]
        section_of, sections, first = [], [], 0
        for k, digest in enumerate(digests):
            section_of.append(len(sections))
            if digest[0] % SECTION == 0 or k + 1 == len(digests):
                sections.append(_hash(b"".join(digests[first : k + 1])))
                first = k + 1
        starts, words = common.word_hashes(np.frombuffer(raw, np.uint8), cut=True)
        owner = np.searchsorted(np.cumsum([len(x) for x in lines]), starts, side="right")
        codes = (words >> np.uint64(40)).astype(np.uint32)
        fine = len(codes) <= FINE
        return cls(_hash(b"".join(sections)).hex(), [x[:6] for x in sections], [x[:6] for x in digests], section_of, *((codes, owner) if fine else _pieces(codes, owner)), fine)

    @classmethod
    def parse(cls, fingerprint: str) -> Tree:
        root, mark, rest = fingerprint[:32], fingerprint[32:33], fingerprint[33:]
        sections, paragraphs, section_of, codes, owner = [], [], [], [], []
        for section in rest.split(";") if rest else []:
            sections.append(base64.b64decode(section[:_DIGEST]))
            for p in section[_DIGEST + 1 :].split(","):
                own = np.frombuffer(base64.b64decode(p[_DIGEST:]), np.uint8).reshape(-1, 3).astype(np.uint32)
                codes.append(own[:, 0] << 16 | own[:, 1] << 8 | own[:, 2])
                owner.append(np.full(len(own), len(paragraphs)))
                section_of.append(len(sections) - 1)
                paragraphs.append(base64.b64decode(p[:_DIGEST]))
        whole = lambda x, kind: np.concatenate(x) if x else np.empty(0, kind)
        return cls(root, sections, paragraphs, section_of, whole(codes, np.uint32), whole(owner, np.int64), mark == "~")

    def __str__(self) -> str:
        codes, owner = self.pieces if self.words is None else self.words
        coded = base64.b64encode(codes.astype(">u4").view(np.uint8).reshape(-1, 4)[:, 1:].tobytes()).decode()
        ends = (np.searchsorted(owner, np.arange(len(self.paragraphs)), side="right") * _CODE).tolist()
        out, at, before = [self.root, "." if self.words is None else "~"], 0, -1
        for digest, section, end in zip(self.paragraphs, self.section_of, ends, strict=True):
            if section != before:
                out += [";" if before >= 0 else "", base64.b64encode(self.sections[section]).decode(), ":"]
            else:
                out.append(",")
            out += [base64.b64encode(digest).decode(), coded[at:end]]
            at, before = end, section
        return "".join(out)


def _pieces(codes: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the pieces that the words' codes make, and their paragraphs; a piece ends with its paragraph at the latest."""
    if not len(codes):
        return codes, owner
    last = np.flatnonzero((codes % PIECE == 0) | np.append(owner[1:] != owner[:-1], True))
    first = np.append(0, last[:-1] + 1)
    sums = np.add.reduceat((codes.astype(np.uint64) + np.uint64(1)) * common.powers(len(codes)), first) * common.powers(len(codes), inverse=True)[first]
    return (common.mixed(sums + (last - first).astype(np.uint64)) >> np.uint64(40)).astype(np.uint32), owner[last]


def _left(ours: list[bytes], theirs: list[bytes]) -> list[int]:
    """Numbers of our digests that find no equal one of theirs, each of theirs serving once."""
    spare, out = Counter(theirs), []
    for k, digest in enumerate(ours):
        if spare[digest] > 0:
            spare[digest] -= 1
        else:
            out.append(k)
    return out


def differing(a: Tree, b: Tree) -> list[int]:
    """The paragraphs of a that b lacks: down from the root, only into the sections whose digests b lacks too."""
    if a.root == b.root:
        return []
    inner = lambda x, other: np.flatnonzero(np.isin(x.section_of, _left(x.sections, other.sections))).tolist()
    mine, theirs = inner(a, b), inner(b, a)
    return [mine[k] for k in _left([a.paragraphs[k] for k in mine], [b.paragraphs[k] for k in theirs])]


def likeness(a: Tree | str, b: Tree | str) -> float:
    """Share of pieces that two trees, or fingerprints, have in common (multisets, intersection over union), 1 for equal roots.

    Sections and paragraphs of equal digests count whole, their pieces aren't looked at. With no pieces on one side it is 0.
    Two short texts are compared by words."""
    a, b = (Tree.parse(x) if isinstance(x, str) else x for x in (a, b))
    if a.root == b.root:
        return 1.0
    (x, of), (y, by) = (a.pieces, b.pieces) if a.words is None or b.words is None else (a.words, b.words)
    if not len(x) or not len(y):
        return 0.0
    rest, others = x[np.isin(of, differing(a, b))], y[np.isin(by, differing(b, a))]
    (u, n), (v, m) = np.unique(rest, return_counts=True), np.unique(others, return_counts=True)
    _, i, j = np.intersect1d(u, v, assume_unique=True, return_indices=True)
    both = len(x) - len(rest) + int(np.minimum(n[i], m[j]).sum())
    return both / (len(x) + len(y) - both)


def edits(one: str, other: str) -> list[tuple[int, int]]:
    """Section and paragraph numbers of the first fingerprint whose digests the second lacks: where the edits are."""
    a, b = Tree.parse(one), Tree.parse(other)
    return [(a.section_of[k], k) for k in differing(a, b)]


def edited(text: str, following: str) -> str:
    """The text with its last floor(n/2) code points replaced by as many first ones of the next (or all of it)."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id and fingerprint of every whole text; no shuffle. Null and empty texts have the fingerprint of no words."""

    def work(batch: pa.RecordBatch) -> dict:
        return {"doc_id": batch["doc_id"], "fingerprint": [str(Tree.of(t)) for t in batch["text"].to_pylist()]}

    schema = pa.schema([("doc_id", pa.int64()), ("fingerprint", pa.string())])
    return docs.select(F.col("doc_id").cast("long"), common.whole_text().alias("text")).mapInArrow(common.by_chunks(lambda: work, schema), "doc_id long, fingerprint string")


def with_next(docs: DataFrame, rows_each: int = 2_000, most: int = 20_000) -> tuple[DataFrame, int]:
    """doc_id, text, range, ahead, second: rows dealt into ranges of descending doc_id, each with the head of the next as well.

    One shuffle of the texts. Ranges come from quantiles of the ids, most of them at the most (a range is streamed, not
    held). The first row of each range is sent to the range before it too (ahead = true; wrapping round), so that no row
    needs another task. Rows of one doc_id follow by text; rows without doc_id come last, in the order of a hash of their
    texts (second), by which they are dealt into ranges of their own. The driver holds the ranges' bounds."""
    spark = docs.sparkSession
    order = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), common.whole_text().alias("text"))
    rows = rows.withColumn("first", order).withColumn("second", F.when(F.col("doc_id").isNull(), F.xxhash64("text")).otherwise(F.lit(0)))
    sizes = rows.agg(F.count("doc_id").alias("named"), F.count_if(F.col("doc_id").isNull()).alias("unnamed")).first()
    n = min(most, sizes["named"] // rows_each)
    slices = max(1, min(most, sizes["unnamed"] // rows_each))
    found = rows.where("doc_id is not null").agg(F.percentile_approx("first", [k / n for k in range(1, n)], 10 * n)).first()[0] if n > 1 else None
    cuts = np.unique(np.array(found or [], np.int64))

    @F.pandas_udf("int")
    def range_of(first: pd.Series, second: pd.Series) -> pd.Series:
        ids = first.to_numpy(np.int64)
        named = len(cuts) - np.searchsorted(cuts, ids, side="right")
        unnamed = len(cuts) + 1 + np.floor((second.to_numpy(np.int64) / 2.0**64 + 0.5) * slices).clip(0, slices - 1)
        return pd.Series(np.where(ids == -(1 << 63), unnamed, named).astype(np.int32))

    ranged = rows.withColumn("range", range_of("first", "second"))
    top = F.max(F.struct("first", F.bitwise_not("second").alias("second")))
    heads = sorted((r["range"], r["head"]["first"], ~r["head"]["second"]) for r in ranged.drop("text").groupBy("range").agg(top.alias("head")).collect())
    before = [(first, second, heads[k - 1][0]) for k, (_, first, second) in enumerate(heads)]  # the first range's head follows the last range
    at = spark.createDataFrame(before, "first long, second long, before int")
    here = F.struct(F.col("range").alias("range"), F.lit(False).alias("ahead"))
    also = F.struct(F.col("before").alias("range"), F.lit(True).alias("ahead"))
    sent = ranged.join(F.broadcast(at), ["first", "second"], "left").select("doc_id", "text", "second", F.explode(F.when(F.col("before").isNull(), F.array(here)).otherwise(F.array(here, also))).alias("to"))
    return sent.select("doc_id", "text", "second", "to.range", "to.ahead"), len(heads)


def compare_with_next(docs: DataFrame) -> DataFrame:
    """Fingerprints of every whole text and of its edited text, and their likenesses; see with_next() for the order.

    edited_paragraphs: the paragraphs that the edited text lacks. Null and empty texts count as empty; a lone document is its
    own next. Repeated rows come out repeated, an empty table gives no rows, other columns are ignored. A text of any length
    is read whole; a task holds two of them."""
    common.ready(docs.sparkSession)
    sent, n = with_next(docs)
    names = [x.strip().split()[0] for x in SCHEMA.split(",")]
    schema = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), *[(x, pa.string()) for x in names[2:5]], *[(x, pa.float64()) for x in names[5:7]], (names[7], pa.list_(pa.int32()))])

    def rows(batches: Iterator[pa.RecordBatch]):
        for batch in batches:
            for part in common.pieces(batch):
                yield from zip(part["doc_id"].to_pylist(), part["text"].to_pylist(), part["range"].to_pylist(), part["ahead"].to_pylist(), strict=True)

    def answer(doc_id, text: str, tree: Tree, following: str, next_tree: Tree) -> tuple:
        changed = edited(text, following)
        other = Tree.of(changed) if changed != text else tree
        return doc_id, len(text), hashlib.sha256(changed.encode("utf-8")).hexdigest(), str(tree), str(other), likeness(tree, other), likeness(tree, next_tree), differing(tree, other)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        held = None  # the row before, which waits for its next
        for doc_id, text, where, ahead in rows(batches):
            tree = Tree.of(text)
            if held is not None and held[3] == where:
                out.append(answer(*held[:3], text, tree))
            held = None if ahead else (doc_id, text, tree, where)
            if len(out) >= 64:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    order = [F.asc("range"), F.asc("ahead"), F.desc_nulls_last("doc_id"), F.asc("second"), F.asc("text")]
    return sent.repartition(max(1, n), "range").sortWithinPartitions(*order).mapInArrow(run, SCHEMA)


def op3_merkle_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compare_with_next(common.table(spark, sf_dir, "documents"))
