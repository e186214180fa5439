"""BPE encoding and decoding by tree concatenation.

White space never joins two tokens here, so a word is encoded once and remembered. A long word falls into
units at the tokenizer's own splits; a long unit is cut into leaves of equal length. Neighbours are joined up a binary tree: the text around each cut
is encoded again in a window that grows until a token at each end of it agrees, in place and id, with the
token that its side has. Two tokens side by side in one encoding may stand side by side in any, so the
joined ids are those of the whole unit.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

#: Units of a word longer than this many characters are encoded as trees, from leaves of half the size.
LONG = 2048
#: Characters on each side of a cut in the first window.
WINDOW = 64
#: Words that a worker remembers before it starts anew; bounds its memory.
REMEMBERED = 400_000
#: The white space that the tokenizer removes, and marks that may end a word.
_GAPS = re.compile("[\t-\r \x85\xa0  -     　]+")
_MARKS = ".,!?;:*#$%&|"
#: Texts with these are not lower-cased ahead of the tokenizer, which has rules of its own for them.
_TURN = re.compile("<\\||[İ̀-\U0010ffff]")


def _byte_marks() -> list[str]:
    """The character that stands for each byte: itself if it is visible in Latin-1, else the next from 256 on."""
    seen = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(seen)]
    return [chr(b) if b in set(seen) else chr(256 + hidden.index(b)) for b in range(256)]


_BYTE = _byte_marks()


def default_vocabulary() -> str:
    from seqshield import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class TreeEncoder:
    """Encodes whole texts as the tokenizer file says, word by word, long words as trees."""

    def __init__(self, path: str, long: int = LONG, window: int = WINDOW):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.long, self.window = long, window
        self.held: dict[str, tuple[str, str, int]] = {}
        self.trees = 0  # units encoded as trees
        added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.added = re.compile("(" + "|".join(map(re.escape, sorted(added, key=len, reverse=True))) + ")") if added else None
        self.names = {i: t for t, i in self.tokenizer.get_vocab(with_added_tokens=True).items()}

    def ids(self, text: str) -> list[int]:
        return self.tokenizer.encode(text, add_special_tokens=False).ids

    def _tokens(self, encoding, at: int) -> list[tuple[int, int]]:
        """(first byte, id) of each token, for a text that begins at byte `at`."""
        out = []
        for i, token in zip(encoding.ids, encoding.tokens):
            out.append((at, i))
            at += len(token.removesuffix("</w>"))
        return out

    def _join(self, word: str, left: list, right: list, cut: int, first: int, last: int, byte: int) -> list:
        """Tokens of word[first:last] from those of word[first:cut] and word[cut:last]; cut, first and last count characters, byte the bytes before first."""
        size = self.window
        before, after = {x: n for n, x in enumerate(left)}, {x: n for n, x in enumerate(right)}
        while True:
            lo, hi = max(first, cut - size), min(last, cut + size)
            middle = self._tokens(self.tokenizer.encode(word[lo:hi], add_special_tokens=False), byte + len(word[first:lo].encode()))
            head = 0 if lo == first else next((m for m, x in enumerate(middle) if x in before), None)
            tail = len(middle) - 1 if hi == last else next((m for m in range(len(middle) - 1, -1, -1) if middle[m] in after), None)
            if head is not None and tail is not None and head <= tail:
                kept = [] if lo == first else left[: before[middle[head]]]
                rest = [] if hi == last else right[after[middle[tail]] + 1 :]
                return kept + middle[head : tail + 1] + rest
            size *= 2

    def long_word(self, word: str) -> list[int]:
        """Ids of one normalised unit, encoded as a tree of halves."""
        self.trees += 1
        step = max(2, self.long // 2)
        spots, byte, parts = range(0, len(word), step), 0, []
        for a, e in zip(spots, self.tokenizer.encode_batch([word[a : a + step] for a in spots], add_special_tokens=False)):
            parts.append((a, min(len(word), a + step), byte, self._tokens(e, byte)))
            byte += len(word[a : a + step].encode())
        while len(parts) > 1:
            paired = [(a, b, byte, self._join(word, x, y, cut, a, b, byte)) for (a, cut, byte, x), (_, b, _, y) in zip(parts[0::2], parts[1::2])]
            parts = paired + parts[len(parts) - len(parts) % 2 :]
        return [i for _, i in parts[0][3]]

    def units(self, part: str) -> list[int]:
        """Ids of a part of a long word: long units as trees, the shorter ones between them together."""
        if len(part) <= self.long:
            return self.ids(part)
        plain = self.tokenizer.normalizer.normalize_str(part) if self.tokenizer.normalizer else part
        out, done = [], 0
        for _, (a, b) in self.tokenizer.pre_tokenizer.pre_tokenize_str(plain):
            if b - a > self.long:
                out += self.ids(plain[done:a]) + self.long_word(plain[a:b])
                done = b
        return out + self.ids(plain[done:])

    def word(self, word: str, split: bool = False) -> tuple[str, str, int]:
        """(ids joined by a space, tokens joined by a space, number) of a word, remembered; split: it is one unit before the merges, lower case."""
        if len(word) > self.long:
            ids = [i for part in (self.added.split(word) if self.added else [word]) for i in self.units(part)]
        elif split:
            ids = [t.id for t in self.tokenizer.model.tokenize(word if word.isascii() else "".join([_BYTE[b] for b in word.encode()]))]
        else:
            ids = self.ids(word)
        got = " ".join(map(str, ids)), " ".join([self.names[i] for i in ids]), len(ids)
        if len(word) <= min(64, self.long):
            self.held[word] = got
        return got

    def encode(self, text: str) -> tuple[str, str, int]:
        """(ids, decoded text, number of tokens) of a whole text."""
        held, word = self.held, self.word
        if len(held) > REMEMBERED:
            held.clear()
        if _TURN.search(text) is None:
            text = text.lower()
            out = []
            for w in _GAPS.split(text):
                got = held.get(w)
                if got is None:
                    core = w.rstrip(_MARKS)
                    if core and len(core) < len(w) and core[-1].isalpha():
                        out.append(held.get(core) or word(core, core.isalpha()))
                        w = w[len(core) :]
                        got = held.get(w)
                    got = got or word(w, w.isalpha() or not w.strip(_MARKS))
                out.append(got)
        else:
            out = [held.get(w) or word(w) for w in _GAPS.split(text)]
        out = [x for x in out if x[2]]
        return " ".join([x[0] for x in out]), " ".join([x[1] for x in out]), sum([x[2] for x in out])


_encoders: dict[tuple, TreeEncoder] = {}


def encoder(path: str) -> TreeEncoder:
    if path not in _encoders:
        _encoders[path] = TreeEncoder(path)
    return _encoders[path]


def _run(path: str, texts: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(path)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                ids, some = batch.column(0).slice(at, 256), batch.column(1).slice(at, 256)
                got = [coder.encode(t or "") for t in some.to_pylist()]
                count = pa.array([g[2] for g in got], pa.int64())
                if texts:
                    rest = [pa.array([list(map(int, g[0].split())) for g in got], pa.list_(pa.int32())), pa.array([g[1] for g in got], pa.string())]
                    names = ["ids", "decoded"]
                else:
                    rest = [pa.array([hashlib.sha256(g[k].encode()).hexdigest() for g in got], pa.string()) for k in (0, 1)]
                    names = ["ids_sha256", "decoded_sha256"]
                yield pa.RecordBatch.from_arrays([ids, count, *rest], ["doc_id", "n_tokens", *names])

    return run


def _id_type(docs: DataFrame) -> str:
    return docs.schema["doc_id"].dataType.simpleString()


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids, decoded of every document; null texts count as empty and have no tokens.

    Repeated rows and rows without an id give results of their own; other columns are ignored; an empty
    table gives none; no length of text is cut.
    """
    return docs.select("doc_id", "text").mapInArrow(_run(path or default_vocabulary(), True), f"doc_id {_id_type(docs)}, n_tokens long, ids array<int>, decoded string")


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """As encode(), with SHA-256 in place of ids and decoded text: doc_id, n_tokens, ids_sha256, decoded_sha256."""
    return docs.select("doc_id", "text").mapInArrow(_run(path or default_vocabulary(), False), f"doc_id {_id_type(docs)}, n_tokens long, ids_sha256 string, decoded_sha256 string")
