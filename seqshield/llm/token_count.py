"""Edit-aware token counts.

A document keeps a segment tree: its leaves hold runs of pre-tokens as text with their number of tokens,
inner nodes hold sums. An edit replaces a span. The tree finds the leaves it touches, the text from a safe
boundary before the edit is split again until it meets a leaf boundary that is still one, and these leaves
give way to new ones of LEAF pre-tokens. A subtree that has grown lopsided is built anew, so paths stay
logarithmic and the work of an edit depends on its own length, not on the text's or on earlier edits.
"""

from __future__ import annotations

import base64
from collections.abc import Callable, Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

#: Pre-tokens of a leaf, and how many pre-tokens' counts a worker remembers; the latter bounds its memory.
LEAF, REMEMBERED = 64, 500_000
#: A boundary depends on at most this many characters after it, by the look-ahead of the split pattern.
MARGIN = 2

Edit = tuple[int, int, str]


class Counter:
    """Token counts of pre-tokens under a public vocabulary of ranked merges."""

    def __init__(self, path: str, pattern: str):
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encoding = tiktoken.Encoding("counted", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.split = regex.compile(pattern).findall
        self.held: dict[str, int] = {}

    def count(self, piece: str) -> int:
        n = len(self.encoding.encode_ordinary(piece))
        if len(self.held) > REMEMBERED:
            self.held.clear()
        if len(piece) <= 64:
            self.held[piece] = n
        return n

    def counts(self, pieces: list[str]) -> list[int]:
        held, count = self.held.get, self.count
        return [held(p) or count(p) for p in pieces]


class Node:
    """A leaf with its text, or the sums over two subtrees."""

    __slots__ = ("left", "right", "text", "chars", "tokens", "leaves")

    def __init__(self, text: str = "", tokens: int = 0):
        self.left = self.right = None
        self.text, self.chars, self.tokens, self.leaves = text, len(text), tokens, 1


def _leaves(node: Node | None) -> Iterator[Node]:
    todo = [node] if node else []
    while todo:
        n = todo.pop()
        if n.left is None:
            yield n
        else:
            todo += (n.right, n.left)


def _build(leaves: list[Node], a: int, b: int) -> Node | None:
    if b - a < 2:
        return leaves[a] if a < b else None
    return _pair(_build(leaves, a, (a + b) // 2), _build(leaves, (a + b) // 2, b))


def _pair(left: Node | None, right: Node | None) -> Node | None:
    """The sums over both subtrees; built anew if one has over three times the leaves of the other."""
    if left is None or right is None:
        return left or right
    if max(left.leaves, right.leaves) > 3 * min(left.leaves, right.leaves) + 2:
        flat = [*_leaves(left), *_leaves(right)]
        return _build(flat, 0, len(flat))
    node = Node()
    node.left, node.right = left, right
    node.chars, node.tokens, node.leaves = left.chars + right.chars, left.tokens + right.tokens, left.leaves + right.leaves
    return node


def _replace(node: Node, i: int, j: int, new: list[Node]) -> Node | None:
    """The tree with its leaves i to j replaced."""
    if i == 0 and j == node.leaves - 1:
        return _build(new, 0, len(new))
    k = node.left.leaves
    if j < k:
        return _pair(_replace(node.left, i, j, new), node.right)
    if i >= k:
        return _pair(node.left, _replace(node.right, i - k, j - k, new))
    return _pair(_replace(node.left, i, k - 1, new), _replace(node.right, 0, j - k, []))


class TokenTree:
    """The pre-tokens of a text and the sums of their characters and tokens."""

    def __init__(self, text: str, counter: Counter):
        self.counter = counter
        leaves = self._runs(counter.split(text))
        self.root = _build(leaves, 0, len(leaves)) or Node()

    def _runs(self, pieces: list[str]) -> list[Node]:
        counts = self.counter.counts(pieces)
        return [Node("".join(pieces[a : a + LEAF]), sum(counts[a : a + LEAF])) for a in range(0, len(pieces), LEAF)]

    @property
    def total(self) -> int:
        return self.root.tokens

    @property
    def chars(self) -> int:
        return self.root.chars

    @property
    def text(self) -> str:
        return "".join(leaf.text for leaf in _leaves(self.root))

    def find(self, at: int) -> tuple[int, int]:
        """The number of the leaf that holds character `at`, and the leaf's first character."""
        node, number, first = self.root, 0, 0
        while node.left is not None:
            if at >= first + node.left.chars:
                first += node.left.chars
                number += node.left.leaves
                node = node.right
            else:
                node = node.left
        return number, first

    def leaf(self, number: int) -> Node:
        node = self.root
        while node.left is not None:
            if number < node.left.leaves:
                node = node.left
            else:
                number -= node.left.leaves
                node = node.right
        return node

    def edit(self, change: Edit) -> int:
        """Apply a change (start, end, replacement); gives the characters that were split and encoded anew."""
        start, end, new = change
        at, first = self.find(max(0, start - MARGIN))
        last, _ = self.find(max(start, end - 1))
        held = [self.leaf(i).text for i in range(at, last + 1)]
        body = "".join(held)
        body = body[: start - first] + new + body[end - first :]
        work, more = 0, 1
        while True:
            # a few characters on the right show whether the boundary after the body still is one
            ahead, beyond, n = [], 0, last + 1
            while n < self.root.leaves and beyond < MARGIN + 1:
                ahead.append(self.leaf(n).text[: MARGIN + 1 - beyond])
                beyond += len(ahead[-1])
                n += 1
            pieces, size, kept = self.counter.split(body + "".join(ahead)), 0, 0
            work += len(body) + beyond
            while kept < len(pieces) and size < len(body):
                size += len(pieces[kept])
                kept += 1
            if size == len(body):
                break
            # not a boundary any longer: twice as many leaves join, so all passes together stay linear
            body += "".join([self.leaf(i).text for i in range(last + 1, min(self.root.leaves, last + 1 + more))])
            last, more = min(self.root.leaves - 1, last + more), 2 * more
        put = self._runs(pieces[:kept])
        if put and kept % LEAF and kept % LEAF < LEAF // 4 and last + 1 < self.root.leaves and len(self.leaf(last + 1).text) < LEAF * 8:
            # a short run joins the leaf after it, so many small edits leave no trail of small leaves
            last += 1
            after = self.leaf(last)
            put[-1] = Node(put[-1].text + after.text, put[-1].tokens + after.tokens)
        self.root = _replace(self.root, at, last, put) or Node()
        return work


_counters: dict[tuple, Counter] = {}
#: What masked_numbers() replaces, and what with.
_NUMBER = regex.compile(r"[0-9]{2,}")


def masked_numbers(text: str) -> list[Edit]:
    """The edits that mask every number of two or more digits, last first."""
    return [(m.start(), m.end(), "<number>") for m in _NUMBER.finditer(text)][::-1]


def default_vocabulary() -> tuple[str, str]:
    from seqshield import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def recount(docs: DataFrame, edits: Callable[[str], list[Edit]] = masked_numbers, vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """doc_id, n_tokens, n_edits, n_tokens_after, n_chars_encoded, n_chars_after of every document.

    `edits` gives a text's changes in the order in which they apply, each (start, end, replacement) in
    the text as it then is. Null and empty texts have no tokens. Repeated rows and rows without an id give
    results of their own; other columns are ignored; an empty table gives none; whole texts are counted.
    """
    key = vocabulary or default_vocabulary()
    names = ["n_tokens", "n_edits", "n_tokens_after", "n_chars_encoded", "n_chars_after"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if key not in _counters:
            _counters[key] = Counter(*key)
        counter = _counters[key]
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                rows = []
                for text in batch.column(1).slice(at, 512).to_pylist():
                    tree = TokenTree(text or "", counter)
                    before, changes = tree.total, edits(text or "")
                    encoded = sum(map(tree.edit, changes))
                    rows.append((before, len(changes), tree.total, encoded, tree.chars))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, 512), *(pa.array(c, pa.int64()) for c in zip(*rows))], ["doc_id", *names])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{n} long" for n in names))
