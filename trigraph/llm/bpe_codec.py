"""BPE encoding and decoding by a depth-first walk over the trie of distinct words."""

from __future__ import annotations

import hashlib
import struct
import sys
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import common, wordbpe

#: Token pairs whose compatibility a worker remembers; beyond it, it begins anew.
PAIRS = 200_000


class TrieEncoder:
    """Encodes words without merging them: the last token of each prefix follows from the last tokens of shorter ones.

    The encoding of a word is the one cut into vocabulary tokens in which no neighbouring pair would have merged
    otherwise. So the last token of a prefix is the suffix token that is compatible with the last token of what stands
    before it. Words are walked in sorted order, which visits the trie of their letters depth first: the states on the
    current path are a stack, and a shared prefix keeps its states."""

    def __init__(self, bpe: wordbpe.WordBpe):
        self.bpe = bpe
        ends = len(wordbpe.END)
        self.inner = {s: i for s, i in bpe.vocab.items() if not s.endswith(wordbpe.END) or len(s) == ends}
        self.final = {s[:-ends]: i for s, i in bpe.vocab.items() if s.endswith(wordbpe.END) and len(s) > ends}
        self.reach = _reach(self.inner), _reach(self.final)
        self.pairs: dict[int, bool] = {}
        self.whole: dict[int, bool] = {}

    def compatible(self, left: int, right: int) -> bool:
        """Whether the two tokens stay apart side by side."""
        if len(self.pairs) >= PAIRS:
            self.pairs.clear()
        found = self.pairs[left << 20 | right] = self._apart(left, right, len(self.bpe.merge))
        return found

    def _apart(self, left: int, right: int, limit: int, first: bool = False) -> bool:
        """Undoes the tokens' merges from the latest, looking for an earlier one across; first: the two themselves may merge."""
        lefts, rights, ranks, merge = self.bpe.left, self.bpe.right, self.bpe.rank, self.bpe.merge
        ours = False  # limit and ours: the rank and side of the merge undone last
        while True:
            rank = merge.get(left << 20 | right)
            if not first and rank is not None and (rank < limit or rank == limit and ours):
                return False
            first = False
            a, b = ranks[left], ranks[right]
            if a < 0 and b < 0:
                return True
            if a > b:
                left, limit, ours = rights[left], a, False
            else:
                right, limit, ours = lefts[right], b, True

    def alone(self, token: int) -> bool:
        """Whether the token's own string encodes to it: nothing across its halves merges before its own rank, nor within them."""
        found = self.whole.get(token)
        if found is None:
            bpe = self.bpe
            one, other, top = bpe.left[token], bpe.right[token], bpe.rank[token]
            found = top < 0 or max(bpe.rank[one], bpe.rank[other]) <= top and self.alone(one) and self.alone(other) and self._apart(one, other, top, first=True)
            self.whole[token] = found
        return found

    def last_token(self, path: str, end: int, names: dict[str, int], reach: dict[str, int], last: list[int]) -> tuple[int, int]:
        """The last token of path[:end] and where it starts, from the states of the shorter prefixes."""
        get, pairs = names.get, self.pairs
        longest = reach.get(path[end - 3 : end], 2) if end > 2 else end
        for start in range(end - longest if end > longest else 0, end):
            token = get(path[start:end])
            if token is not None:
                if start:
                    fits = pairs.get(last[start] << 20 | token)
                    if fits or fits is None and self.compatible(last[start], token):
                        return token, start
                elif self.alone(token):
                    return token, start
        raise ValueError(f"no encoding of {path[:end]!r}")

    def encode_all(self, words: list[str]) -> dict[str, bytes]:
        """Ids, as little-endian unsigned 32-bit integers, of distinct words.

        A state is the last token of a prefix and where it starts: a word's ids are read off backwards, from start to start,
        so memory is linear in the longest word, of whatever length."""
        out: dict[str, bytes] = {}
        last, begin = [-1], [0]
        before = ""
        for path, word in sorted((self.bpe.symbols(w), w) for w in words):
            shared, most = 0, min(len(before), len(path) - 1, len(last) - 1)
            while shared < most and before[shared] == path[shared]:
                shared += 1
            del last[shared + 1 :], begin[shared + 1 :]
            for end in range(shared + 1, len(path)):
                token, start = self.last_token(path, end, self.inner, self.reach[0], last)
                last.append(token)
                begin.append(start)
            token, at = self.last_token(path, len(path), self.final, self.reach[1], last)
            ids = array("I", [token])
            while at:
                ids.append(last[at])
                at = begin[at]
            ids.reverse()
            out[word] = _little(ids)
            before = path
        return out


def _reach(names: dict[str, int]) -> dict[str, int]:
    """The length of the longest name with each ending of three letters; other names have two letters at most."""
    out: dict[str, int] = {}
    for name in names:
        if len(name) > 2:
            out[name[-3:]] = max(len(name), out.get(name[-3:], 0))
    return out


def _little(ids: array) -> bytes:
    if sys.byteorder == "big":
        ids.byteswap()
    return ids.tobytes()


class Codec:
    """Encodes and decodes whole texts; remembers words."""

    def __init__(self, path: str):
        self.bpe = wordbpe.load(path)
        self.trie = TrieEncoder(self.bpe)
        self.special = {s: struct.pack("<I", i) for s, i in self.bpe.special.items()}
        self.memo = common.Memo(self.special)
        self.names = np.array([self.bpe.names[i] for i in range(len(self.bpe.names))], object)

    def learn(self, new: set[str], runs: set[str]) -> None:
        """Adds the ids of pre-tokens, and in passing those of runs of several, which are theirs in order."""
        cut = {run: wordbpe.PRETOKEN.findall(run) for run in runs}
        known = self.memo.known
        self.memo.add(self.trie.encode_all([*new.union(*cut.values()).difference(known)]))
        self.memo.add({run: b"".join(map(known.__getitem__, words)) for run, words in cut.items() if run not in known}, keep=False)

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text; a long one goes part by part."""
        if max(map(len, texts), default=0) <= common.PART:
            return self._encode(texts)
        return [b"".join(self._encode([part])[0] for part in common.parts(t, cut=wordbpe.APART)) for t in texts]

    def _encode(self, texts: list[str]) -> list[bytes]:
        cut = [self.bpe.pieces(t) for t in texts]
        known = self.memo.known
        new, runs = ({x for words, whole in cut if whole is kind for x in words}.difference(known) for kind in (False, True))
        self.learn(new, runs)
        coded = [b"".join(map(known.__getitem__, words)) for words, _ in cut]
        self.memo.settle()
        return coded

    def decoded(self, ids: bytes) -> Iterator[str]:
        """The decoded text part by part: the tokens' strings with a blank between them, as this tokenizer has no decoder of its own."""
        numbers = np.frombuffer(ids, "<u4")
        for at in range(0, len(numbers), common.PART):
            yield (" " if at else "") + " ".join(self.names[numbers[at : at + common.PART]].tolist())

    def decode(self, ids: bytes) -> str:
        return "".join(self.decoded(ids))


def sha256(texts: Iterator[str]) -> str:
    out = hashlib.sha256()
    for t in texts:
        out.update(t.encode("utf-8"))
    return out.hexdigest()


_codecs: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    if path not in _codecs:
        _codecs[path] = Codec(path)
    return _codecs[path]


def encode_texts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids (array of ints) of every whole text, in one narrow pass.

    Null and empty texts have no ids. Repeated rows come out repeated, other columns are ignored, no row is dropped."""
    return _coded(docs, path, lambda c, coded: {"ids": [np.frombuffer(x, "<u4").astype(np.int32) for x in coded]}, [("ids", pa.list_(pa.int32()))], "ids array<int>")


def decode_ids(coded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text decoded from a column ids; null ids decode to the empty text."""
    path = path or wordbpe.default_path()

    def make():
        own = codec(path)
        return lambda batch: {"doc_id": batch["doc_id"], "text": [own.decode(np.asarray(x or [], "<u4").tobytes()) for x in batch["ids"].to_pylist()]}

    schema = pa.schema([("doc_id", pa.int64()), ("text", pa.string())])
    return coded.select(F.col("doc_id").cast("long"), "ids").mapInArrow(common.by_chunks(make, schema), "doc_id long, text string")


def encode_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every whole text: encodes it, decodes the ids, keeps digests.

    Null and empty texts have 0 tokens and the digests of nothing. Repeated rows come out repeated; an empty table gives
    no rows; other columns are ignored. A long text goes part by part; a word of any length takes memory in proportion."""

    def digests(own: Codec, coded: list[bytes]) -> dict:
        return {
            "n_tokens": [len(x) // 4 for x in coded],
            "ids_sha256": [hashlib.sha256(x).hexdigest() for x in coded],
            "decoded_sha256": [sha256(own.decoded(x)) for x in coded],
        }

    return _coded(docs, path, digests, [("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())], "n_tokens long, ids_sha256 string, decoded_sha256 string")


def _coded(docs: DataFrame, path: str | None, columns, fields: list, ddl: str) -> DataFrame:
    path = path or wordbpe.default_path()

    def make():
        own = codec(path)

        def work(batch: pa.RecordBatch) -> dict:
            return {"doc_id": batch["doc_id"]} | columns(own, own.encode(batch["text"].to_pylist()))

        return work

    rows = docs.select(F.col("doc_id").cast("long"), common.whole_text().alias("text"))
    return rows.mapInArrow(common.by_chunks(make, pa.schema([("doc_id", pa.int64()), *fields])), f"doc_id long, {ddl}")


def op4_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_digests(common.table(spark, sf_dir, "documents"))
