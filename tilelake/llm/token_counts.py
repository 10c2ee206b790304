"""Token counts that survive edits.

A document keeps its pre-tokens in blocks, and over the blocks a segment tree with the sums of their characters and of
their tokens. An edit is found by a walk down the character sums. The text is matched again from the first pre-token
whose match could have looked at an edited character, until a match starts where an old pre-token started behind the
edit; from there on all matches are the old ones. Only those pre-tokens are encoded again, and only the sums on the
paths of their blocks change.
"""

from __future__ import annotations

import base64

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from tilelake.llm.common import text_slices

BLOCK = 64
#: How far beyond its end a match of the pattern may look: a contraction or the white space before a word, 2.
CONTEXT = 2


class TokenTree:
    """Text, pre-token lengths and token counts of one document. `count` maps a pre-token to its number of tokens."""

    def __init__(self, text: str, pattern, count):
        self.text, self.pattern, self.count = text, pattern, count
        parts = pattern.findall(text)
        self.encoded = len(parts)
        self._build([len(x) for x in parts], list(map(count, parts)))

    def _build(self, lengths: list[int], counts: list[int]) -> None:
        cut = range(0, max(1, len(lengths)), BLOCK)
        self.lengths = [lengths[k : k + BLOCK] for k in cut]
        self.counts = [counts[k : k + BLOCK] for k in cut]
        self.size = 1 << (len(self.lengths) - 1).bit_length()
        pad = [0] * (self.size - len(self.lengths))
        self.chars = [0] * self.size + list(map(sum, self.lengths)) + pad
        self.tokens = [0] * self.size + list(map(sum, self.counts)) + pad
        for k in range(self.size - 1, 0, -1):
            self.chars[k] = self.chars[2 * k] + self.chars[2 * k + 1]
            self.tokens[k] = self.tokens[2 * k] + self.tokens[2 * k + 1]

    @property
    def total(self) -> int:
        return self.tokens[1]

    def _find(self, at: int) -> tuple[int, int, int]:
        """Block, place in it and start of the pre-token that covers character `at` (the last one beyond the end)."""
        node, start = 1, 0
        while node < self.size:
            node *= 2
            if at - start >= self.chars[node] and self.chars[node + 1]:
                start += self.chars[node]
                node += 1
        block = node - self.size
        lengths = self.lengths[block] if block < len(self.lengths) else []
        for k, n in enumerate(lengths):
            if at < start + n or k == len(lengths) - 1:
                return block, k, start
            start += n
        return block, 0, start

    def edit(self, start: int, end: int, new: str) -> int:
        """Put `new` in place of text[start:end]; returns how many pre-tokens were encoded again."""
        if not 0 <= start <= end <= len(self.text):
            raise ValueError("an edit must lie within the text")
        text = self.text[:start] + new + self.text[end:]
        shift = len(new) - (end - start)
        block, place, at = self._find(max(0, start - CONTEXT))
        first = (block, place)
        lengths, counts, old = [], [], at
        here = list(self.lengths[block]) if block < len(self.lengths) else []
        joined = None
        for match in self.pattern.finditer(text, pos=at):
            if match.start() >= start + len(new):
                while old < match.start() - shift and block < len(self.lengths):
                    if place < len(here):
                        old += here[place]
                        place += 1
                    else:
                        block, place = block + 1, 0
                        here = self.lengths[block] if block < len(self.lengths) else []
                if old == match.start() - shift >= end and block < len(self.lengths):
                    joined = (block, place)
                    break
            lengths.append(match.end() - match.start())
            counts.append(self.count(match.group()))
        last = joined or (len(self.lengths) - 1, len(self.lengths[-1]))
        self.text = text
        self._splice(first, last, lengths, counts)
        self.encoded += len(lengths)
        return len(lengths)

    def _splice(self, first, last, lengths, counts):
        (b0, p0), (b1, p1) = first, last
        new_lengths = self.lengths[b0][:p0] + lengths + self.lengths[b1][p1:]
        new_counts = self.counts[b0][:p0] + counts + self.counts[b1][p1:]
        for k in range(b0, b1 + 1):
            self.lengths[k], self.counts[k] = ([], []) if k > b0 else (new_lengths, new_counts)
        if len(new_lengths) > 4 * BLOCK:  # too long a leaf: deal the same pre-tokens out anew, nothing is encoded
            self._build([x for b in self.lengths for x in b], [x for b in self.counts for x in b])
            return
        for k in range(b0, b1 + 1):
            node = k + self.size
            self.chars[node], self.tokens[node] = sum(self.lengths[k]), sum(self.counts[k])
            while node > 1:
                node >>= 1
                self.chars[node] = self.chars[2 * node] + self.chars[2 * node + 1]
                self.tokens[node] = self.tokens[2 * node] + self.tokens[2 * node + 1]


class _Counts(dict):
    def __init__(self, encode, limit=400_000):
        self.encode, self.limit = encode, limit

    def __missing__(self, word):
        if len(self) > self.limit:
            self.clear()
        n = self[word] = len(self.encode(word))
        return n


_COUNTERS: dict[tuple, tuple] = {}


def counter(path: str, pattern: str):
    """(compiled pattern, pre-token -> number of tokens) for a rank file, one per worker process."""
    if (path, pattern) not in _COUNTERS:
        import tiktoken

        with open(path, "rb") as file:
            ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in file if x.strip())}
        own = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        _COUNTERS[path, pattern] = regex.compile(pattern), _Counts(own.encode_ordinary).__getitem__
    return _COUNTERS[path, pattern]


#: Personal data that the query's edits take out: e-mail addresses, and runs of digits as in telephone and card numbers.
PERSONAL = [(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}", "[email]"), (r"\+?\d[\d ().-]{6,}\d", "[number]")]


def found_edits(text: str, patterns) -> list[tuple[int, int, str]]:
    """Edits that replace each match, last first, so that earlier places stay true; overlapping matches: the first."""
    spans, out = sorted((m.start(), m.end(), new) for p, new in patterns for m in p.finditer(text)), []
    for span in spans:
        if not out or span[0] >= out[-1][1]:
            out.append(span)
    return out[::-1]


def count_tokens(docs: DataFrame, path: str, pattern: str, patterns=PERSONAL, edits: str | None = None) -> DataFrame:
    """doc_id, n_pretokens, n_tokens, n_edits, n_recounted (pre-tokens encoded again), n_tokens_edited.

    Edits are the matches of `patterns`, or the column `edits` of docs: array<struct<start, end, new>>, applied in the
    order given, each to the text that the ones before left (null: none). One row per input row, without a shuffle; a
    null text is the empty one.
    """

    def run(batches):
        compiled, count = counter(path, pattern)
        looks = [(regex.compile(p), new) for p, new in patterns]
        for batch in text_slices(batches):
            rows = []
            given = batch.column("edits").to_pylist() if edits else [None] * batch.num_rows
            for text, own in zip(batch.column("text").to_pylist(), given, strict=True):
                tree = TokenTree(text or "", compiled, count)
                before, pieces = tree.total, tree.encoded
                todo = [(x["start"], x["end"], x["new"]) for x in own or []] if edits else found_edits(text or "", looks)
                again = sum(tree.edit(*x) for x in todo)
                rows.append((pieces, before, len(todo), again, tree.total))
            names = ["n_pretokens", "n_tokens", "n_edits", "n_recounted", "n_tokens_edited"]
            columns = [pa.array(c, pa.int64()) for c in (zip(*rows, strict=True) if rows else [[]] * 5)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), *columns], ["doc_id", *names])

    source = docs.select("doc_id", "text", *([docs[edits].alias("edits")] if edits else []))
    return source.mapInArrow(
        run, "doc_id long, n_pretokens long, n_tokens long, n_edits long, n_recounted long, n_tokens_edited long"
    )
