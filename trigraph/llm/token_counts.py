"""Token counts by the whole-token shortcut."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import common, wordbpe

SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"


def whole_tokens(path: str) -> frozenset[str]:
    """The vocabulary strings proven to encode alone, as one pre-token, to exactly one token: their own.

    A string that cuts into several pre-tokens, changes under normalisation or is never reached by the merges is out."""
    bpe = wordbpe.load(path)
    found = []
    for name in bpe.vocab:
        if name.endswith(wordbpe.END) and len(name) > len(wordbpe.END):
            try:
                found.append((name, bytes(map(bpe.bytes_of.__getitem__, name[: -len(wordbpe.END)])).decode("utf-8")))
            except (UnicodeDecodeError, KeyError):
                continue
    coded = bpe.library.encode_batch([word for _, word in found], add_special_tokens=False)
    return frozenset(word for (name, word), e in zip(found, coded, strict=True) if e.ids == [bpe.vocab[name]] and bpe.pretokens(word) == [word])


class Counter:
    """Tokens of texts: whole tokens count one by a look-up, the other distinct words are merged in bulk once.

    Words are remembered, the runs between white space that hold several are cut anew in each chunk."""

    def __init__(self, path: str, whole: frozenset[str]):
        self.bpe = wordbpe.load(path)
        self.memo = common.Memo(dict.fromkeys([*whole, *self.bpe.special], 1))

    def merged(self, words: list[str]) -> dict[str, int]:
        """Merges the words together, a blank between them: each with its count."""
        ids = self.bpe.library.encode(" ".join(words), add_special_tokens=False).word_ids
        counts = [0] * len(words)
        for i in ids:
            counts[i] += 1
        return dict(zip(words, counts, strict=True))

    def learn(self, new: set[str], runs: set[str]) -> None:
        """Adds counts of pre-tokens, and in passing those of runs of several, which are their sums."""
        cut = {run: wordbpe.PRETOKEN.findall(run) for run in runs}
        known = self.memo.known
        rest = new.union(*cut.values()).difference(known)
        if rest:
            self.memo.add(self.merged(sorted(rest)))
        self.memo.add({run: sum(map(known.__getitem__, words)) for run, words in cut.items() if run not in known}, keep=False)

    def counts(self, texts: list[str]) -> list[int]:
        """The tokens of each text; a long one goes part by part."""
        if max(map(len, texts), default=0) <= common.PART:
            return self._counts(texts)
        return [sum(self._counts([part])[0] for part in common.parts(t, cut=wordbpe.APART)) for t in texts]

    def _counts(self, texts: list[str]) -> list[int]:
        cut = [self.bpe.pieces(t) for t in texts]
        known = self.memo.known
        new, runs = ({x for words, whole in cut if whole is kind for x in words}.difference(known) for kind in (False, True))
        self.learn(new, runs)
        found = [sum(map(known.__getitem__, words)) for words, _ in cut]
        self.memo.settle()
        return found


_counters: dict[str, Counter] = {}


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = 2048) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every whole text; one narrow pass, no shuffle.

    Null and empty texts have 0 bytes and 0 tokens. Repeated rows come out repeated; other columns are ignored. An empty
    table gives no rows. A long text is counted part by part, a long word is merged but not remembered. The
    only broadcast is the set of whole tokens, at most the vocabulary's size."""
    path = path or wordbpe.default_path()
    whole = docs.sparkSession.sparkContext.broadcast(whole_tokens(path))

    def make():
        if path not in _counters:
            _counters[path] = Counter(path, whole.value)
        counter = _counters[path]

        def work(batch: pa.RecordBatch) -> dict:
            tokens = counter.counts(batch["text"].to_pylist())
            return {"doc_id": batch["doc_id"], "n_bytes": batch["n_bytes"], "n_tokens": tokens, "over_limit": [n > limit for n in tokens]}

        return work

    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_())])
    rows = docs.select(F.col("doc_id").cast("long"), common.whole_text().alias("text")).withColumn("n_bytes", F.octet_length("text").cast("long"))
    return rows.mapInArrow(common.by_chunks(make, schema), SCHEMA)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(common.table(spark, sf_dir, "documents"))
