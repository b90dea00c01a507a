"""Helpers shared by the corpus operators: reading tables, shared scratch space, word hashing on byte arrays."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.functions.components import checkpoint_folder, checkpointed

#: ASCII white space of the corpus contracts: space and the control characters tab to carriage return.
SPACES = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
#: Rows, and bytes of strings, that a kernel turns into Python objects at a time; they bound a worker's memory, not the result.
CHUNK, CHUNK_BYTES = 256, 2 << 20
#: Bytes of an Arrow batch on its way to a worker, unless the session has its own bound.
BATCH_BYTES = 4 << 20
#: Bytes, generously counted, of words that a worker remembers; longer words than this many characters aren't remembered at all.
MEMO_BYTES, MEMO_WORD = 96 << 20, 200

_MULT = np.uint64(0x9E3779B97F4A7C15)
_MIX = (np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def whole_text(column: str = "text"):
    """The text as a column; null counts as the empty text."""
    return F.coalesce(F.col(column), F.lit(""))


def ready(spark: SparkSession) -> SparkSession:
    """Makes checkpoint() usable (see checkpoint_folder()) and bounds the bytes of an Arrow batch where the session leaves its default."""
    checkpoint_folder(spark)
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(key) == "67108864b":
        spark.conf.set(key, f"{BATCH_BYTES}b")
    return spark


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a reliable checkpoint in the shared folder."""
    ready(df.sparkSession)
    return checkpointed(df)


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names like the given ones that no column of df has, whatever its case: what the operators call their own columns."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        out.append(name)
        taken.add(name.lower())
    return out


def pieces(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """The batch in slices of at most CHUNK rows and CHUNK_BYTES of strings; a longer row is a slice of its own."""
    sizes = np.zeros(batch.num_rows, np.int64)
    for column in batch.columns:
        if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) or pa.types.is_binary(column.type):
            sizes += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.cumsum(sizes)
    at = 0
    while at < batch.num_rows:
        within = int(np.searchsorted(ends, (ends[at - 1] if at else 0) + CHUNK_BYTES, side="right"))
        stop = min(max(at + 1, within), at + CHUNK, batch.num_rows)
        yield batch.slice(at, stop - at)
        at = stop


def by_chunks(make: Callable[[], Callable[[pa.RecordBatch], dict]], schema: pa.Schema) -> Callable:
    """A mapInArrow function: make() builds a worker's state once, its result turns a small batch into columns."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            for part in pieces(batch):
                columns = work(part)
                yield pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) for f in schema], schema=schema)
        pa.default_memory_pool().release_unused()

    return run


class Memo:
    """What a worker remembers of words, bounded by bytes.

    Beyond the bound it goes back to the words that filled the first third, mostly frequent ones; words that were given
    always stay. Long words, and what is added in passing, are forgotten after each chunk."""

    def __init__(self, always: dict, most: int | None = None):
        self.most = MEMO_BYTES if most is None else most
        self.always, self.first = always, None
        self.known = dict(always)
        self.spent = self.held = 0
        self._passing: list[str] = []

    def add(self, found: dict, keep: bool = True) -> None:
        self.known.update(found)
        if not keep:
            self._passing += found
        elif found:
            letters = [*map(len, found)]
            self.spent += 200 * len(letters) + sum(letters)
            if max(letters) > MEMO_WORD:
                self._passing += [w for w in found if len(w) > MEMO_WORD]

    def settle(self) -> None:
        """Called between chunks, when nothing that was added is needed any more."""
        for word in self._passing:
            self.known.pop(word, None)
        self._passing = []
        if self.first is None and self.spent > self.most // 3:
            self.first, self.held = dict(self.known), self.spent
        if self.spent > self.most:
            self.known, self.spent = dict(self.first or self.always), self.held


def mixed(values: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit values, so that all their bits become usable."""
    values = (values ^ (values >> np.uint64(30))) * _MIX[0]
    values = (values ^ (values >> np.uint64(27))) * _MIX[1]
    return values ^ (values >> np.uint64(31))


with np.errstate(over="ignore"):
    #: A random 64-bit value for each byte, and the white-space and lower-case tables.
    BYTE_CODES = mixed(np.arange(1, 257, dtype=np.uint64) * _MULT)
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[ord(c) for c in SPACES]] = True
LOWERED = np.arange(256, dtype=np.uint8)
LOWERED[65:91] += 32
_BASE, _UNBASE = np.uint64(0x5851F42D4C957F2D), np.uint64(pow(0x5851F42D4C957F2D, -1, 1 << 64))
_powers = {True: np.ones(1, np.uint64), False: np.ones(1, np.uint64)}


def powers(n: int, inverse: bool = False) -> np.ndarray:
    """The first n powers of the hash base, or of its inverse modulo 2**64; kept up to a bound per worker."""
    known = _powers[inverse]
    if len(known) < n:
        size = max(n, 1 << 17)
        steps = np.full(size, _UNBASE if inverse else _BASE, np.uint64)
        steps[0] = 1
        known = np.multiply.accumulate(steps)
        if size <= 1 << 20:
            _powers[inverse] = known
    return known[:n]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of data[start:end] for every span, by one prefix sum over the bytes."""
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(BYTE_CODES[data] * powers(len(data)), out=sums[1:])
    raw = (sums[ends] - sums[starts]) * powers(len(data) + 1, inverse=True)[starts]
    return mixed(raw + (ends - starts).astype(np.uint64) * _MULT)


def word_spans(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the runs of bytes that aren't ASCII white space."""
    solid = np.zeros(len(data) + 2, np.int8)
    solid[1:-1] = ~IS_SPACE[data]
    turns = np.flatnonzero(np.diff(solid))
    return turns[::2], turns[1::2]


#: Bytes, and characters, of a text that are taken up at a time.
PART = 1 << 20


def parts(text, size: int | None = None, cut: re.Pattern = re.compile(r"\s")) -> Iterator:
    """A long text in parts of about so many characters, each ending where cut begins; what has no such place stays whole."""
    size, at = size or PART, 0
    while at < len(text):
        found = cut.search(text, at + size) if len(text) - at > size else None
        stop = found.start() if found else len(text)
        yield text[at:stop] if at or found else text
        at = stop


def cut_long(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, longest: int = 24, rate: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """The spans, those of more bytes than `longest` cut where the four bytes from there on say so, one place in `rate`.

    For scripts without blanks: an edit moves no cut but those next to it."""
    long = np.flatnonzero(ends - starts > longest)
    if not len(long):
        return starts, ends
    turn = np.zeros(len(data) + 1, np.int8)
    turn[starts[long] + 1] += 1
    turn[ends[long]] -= 1
    ahead = np.append(data, np.zeros(3, np.uint8)).astype(np.uint32)
    window = (ahead[:-3] | ahead[1:-2] << np.uint32(8) | ahead[2:-1] << np.uint32(16) | ahead[3:] << np.uint32(24)) * np.uint32(2654435761)
    cuts = np.flatnonzero((np.cumsum(turn[:-1]) > 0) & ((window >> np.uint32(16)) % np.uint32(rate) == 0))
    return np.sort(np.concatenate([starts, cuts])), np.sort(np.concatenate([ends, cuts]))


def word_hashes(data: np.ndarray, cut: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Where the runs of bytes that aren't ASCII white space begin, and their 64-bit hashes; a long text goes part by part.

    cut: long runs in pieces, see cut_long()."""
    found: list[tuple[np.ndarray, np.ndarray]] = []
    at = 0
    while at < len(data):
        stop = len(data)
        if stop - at > PART:
            blanks = (k + int(np.argmax(IS_SPACE[data[k : k + PART]])) for k in range(at + PART, stop, PART) if IS_SPACE[data[k : k + PART]].any())
            stop = next(blanks, stop)
        part = data[at:stop]
        starts, ends = cut_long(part, *word_spans(part)) if cut else word_spans(part)
        found.append((starts + at, span_hashes(part, starts, ends)))
        at = stop
    if len(found) == 1:
        return found[0]
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.empty(0, np.int64), np.empty(0, np.uint64))


def shingle_hashes(text: bytes, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the width-word shingles of a text with A-Z lower-cased.

    With fewer words the whole sequence is one shingle; without words there is none."""
    _, words = word_hashes(LOWERED[np.frombuffer(text, np.uint8)])
    if not len(words):
        return words
    size = min(width, len(words))
    rolled = np.zeros(len(words) - size + 1, np.uint64)
    for k in range(size):
        rolled = rolled * _BASE + words[k : len(words) - size + 1 + k]
    return np.unique(mixed(rolled + np.uint64(size)))
