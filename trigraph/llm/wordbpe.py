"""The word-level BPE vocabulary: its pre-tokens, exactly as the tokenizers library cuts them, and its merge table."""

from __future__ import annotations

import json
from array import array
from functools import lru_cache

import regex

END = "</w>"
#: The white space of Unicode, the pattern of pre-tokens.
WHITE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
PRETOKEN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^" + WHITE + r"\p{L}\p{N}]+")
#: Texts of these characters alone need no library call: no composition, and letter classes that all Unicode versions share.
PLAIN = regex.compile("[\\x00-\\x1b\\x20-\\u024f\\u2010-\\u2027\\u2030-\\u205e\\u20ac]*")

#: Where a text can be cut: nothing composes or makes one pre-token across a blank before an ASCII letter.
APART = regex.compile(r"[ \n](?=[A-Za-z])")
#: Characters at which str.split() cuts but the tokenizer doesn't.
CONTROLS = regex.compile("[\\x1c-\\x1f]")


def default_path() -> str:
    from trigraph import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_letters() -> list[str]:
    """The printable stand-in for each byte: printable Latin-1 stands for itself, others follow from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    free = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(free)) for b in range(256)]


class WordBpe:
    """Vocabulary, merges and pre-tokens of one tokenizer file."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            parts = json.load(f)
        self.library = Tokenizer.from_file(path)
        self.library.no_padding()
        self.library.no_truncation()
        self.vocab: dict[str, int] = parts["model"]["vocab"]
        self.special = {x["content"]: x["id"] for x in parts["added_tokens"]}
        self.names = {i: s for s, i in [*self.vocab.items(), *self.special.items()]}
        self.letters = byte_letters()
        self.bytes_of = {c: b for b, c in enumerate(self.letters)}
        #: By token id: left id, right id and rank of the one merge that makes a token longer than one symbol; rank -1 for others.
        size = max(self.names) + 1
        self.left, self.right, self.rank = (array("i", [-1]) * size for _ in range(3))
        #: Left id, shifted by 20 bits, and right id -> rank.
        self.merge: dict[int, int] = {}
        for rank, (left, right) in enumerate(parts["model"]["merges"]):
            one, other, both = self.vocab[left], self.vocab[right], self.vocab[left + right]
            self.left[both], self.right[both], self.rank[both] = one, other, rank
            self.merge[one << 20 | other] = rank
        self._cut = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")")

    def pieces(self, text: str) -> tuple[list[str], bool]:
        """The text in order, as pre-tokens, or (True) as lower-cased runs between white space that pretokens() cuts alike."""
        if "<|" not in text and (text.isascii() and not CONTROLS.search(text) or PLAIN.fullmatch(text)):
            return text.lower().split(), True
        return self.pretokens(text), False

    def pretokens(self, text: str) -> list[str]:
        """The pre-tokens of a text in order; a special string is one of its own, as in the library's default."""
        if "<|" not in text:
            return self._plain(text)
        out: list[str] = []
        for part in self._cut.split(text):
            out += [part] if part in self.special else self._plain(part)
        return out

    def _plain(self, text: str) -> list[str]:
        if PLAIN.fullmatch(text):
            return PRETOKEN.findall(text.lower())
        cut = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        return [bytes(map(self.bytes_of.__getitem__, word)).decode("utf-8") for word, _ in cut]

    def symbols(self, word: str) -> str:
        """The word in the vocabulary's alphabet, a letter for each byte."""
        return "".join([self.letters[b] for b in word.encode("utf-8")])


@lru_cache(maxsize=2)
def load(path: str) -> WordBpe:
    """One vocabulary for each worker process."""
    return WordBpe(path)
