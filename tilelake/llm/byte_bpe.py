"""Byte-level BPE with a segment tree over byte positions, many words at a time.

Each leaf of a word's tree is a byte position and holds the rank of the pair that starts there, joined with the
position; inner nodes hold the smaller child. The root is then the leftmost pair of the lowest rank. A merge changes
three leaves (the pair itself, its left neighbour's, and the one swallowed), each by a walk to the root. The trees of
a batch of words are rows of one array, so that one numpy step makes one merge in every word that still has one.
"""

from __future__ import annotations

import base64
import gc
import hashlib
import string

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame

from tilelake.llm.common import give_back, text_slices

NONE = (1 << 31) - 1
POS_BITS = 24
#: Longer words have a tree of their own, outside numpy: it makes one merge at a time, and one word has but one.
TOGETHER = 256


class Ranks:
    """A rank file: token bytes per id, and for each pair of ids the id of what they join to."""

    def __init__(self, lines):
        ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}
        self.ranks = ranks
        self.bytes_of = [b""] * (max(ranks.values()) + 1)
        for token, i in ranks.items():
            self.bytes_of[i] = token
        self.single = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        pairs = {}
        for token, i in ranks.items():
            for cut in range(1, len(token)):
                a, b = ranks.get(token[:cut]), ranks.get(token[cut:])
                if a is not None and b is not None:
                    pairs[a << 20 | b] = i
        self.keys = np.fromiter(sorted(pairs), np.int64, len(pairs))
        self.joined = np.array([pairs[k] for k in self.keys.tolist()], np.int64)
        self.pairs = None
        self.flat_bytes = pa.array(self.bytes_of, pa.binary())

    def join(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a << 20 | b
        at = np.searchsorted(self.keys, key)
        at[at == len(self.keys)] = 0
        return np.where((a >= 0) & (b >= 0) & (self.keys[at] == key), self.joined[at], NONE)

    def encode_words(self, words: list[bytes], cells: int = 1 << 19) -> list[bytes]:
        """Ids of each word as little-endian unsigned 32-bit integers."""
        out: list[bytes] = [b""] * len(words)
        sizes: dict[int, list[int]] = {}
        for k, word in enumerate(words):
            whole = self.ranks.get(word)
            if whole is not None:
                out[k] = whole.to_bytes(4, "little")
            elif len(word) > TOGETHER:
                out[k] = self._merge_long(word)
            elif word:
                sizes.setdefault(1 << (len(word) - 1).bit_length(), []).append(k)
        for width, members in sizes.items():
            step = max(1, cells // width)
            for at in range(0, len(members), step):
                self._merge(words, members[at : at + step], width, out)
        return out

    def _merge(self, words, members, width, out):
        n = len(members)
        lengths = np.array([len(words[k]) for k in members])
        flat = np.frombuffer(b"".join(words[k].ljust(width, b"\0") for k in members), np.uint8).reshape(n, width)
        inside = np.arange(width) < lengths[:, None]
        # One more column stands for "no neighbour": its token is -1, so no pair has it.
        token = np.full((n, width + 1), -1, np.int64)
        token[:, :width] = np.where(inside, self.single[flat], -1)
        after = np.tile(np.minimum(np.arange(1, width + 2), width), (n, 1))
        after[np.arange(n), lengths - 1] = width
        before = np.tile(np.arange(-1, width), (n, 1))
        before[:, 0] = width
        tree = np.empty((n, 2 * width), np.int64)
        tree[:, 0] = NONE << POS_BITS
        tree[:, width:] = self.join(token[:, :width].ravel(), token[:, 1:].ravel()).reshape(n, width) << POS_BITS
        tree[:, width:] |= np.arange(width)
        low = width
        while low > 1:
            half = low >> 1
            tree[:, half:low] = np.minimum(tree[:, low : 2 * low : 2], tree[:, low + 1 : 2 * low : 2])
            low = half
        row = np.arange(n)
        while len(row):
            root = tree[row, 1]
            row, root = row[live := root >> POS_BITS != NONE], root[live]
            at = root & (1 << POS_BITS) - 1
            token[row, at] = root >> POS_BITS
            gone = after[row, at]
            follow = after[row, gone]
            after[row, at] = follow
            before[row, follow] = at
            token[row, gone] = -1
            back = before[row, at]
            self._set(tree, row, gone, np.full(len(row), NONE), width)
            self._set(tree, row, at, self.join(token[row, at], token[row, follow]), width)
            has = back < width
            self._set(tree, row[has], back[has], self.join(token[row[has], back[has]], token[row[has], at[has]]), width)
        left = token[:, :width]
        alive = left >= 0
        ids = left[alive].astype("<u4").tobytes()
        ends = np.cumsum(alive.sum(axis=1)) * 4
        start = 0
        for k, end in zip(members, ends.tolist(), strict=True):
            out[k] = ids[start:end]
            start = end

    def _merge_long(self, word: bytes) -> bytes:
        """One word by the same tree with Python's integers, which hold a rank and a position of any size."""
        if self.pairs is None:
            self.pairs = dict(zip(self.keys.tolist(), self.joined.tolist(), strict=True))
        n = len(word)
        width = 1 << (n - 1).bit_length()
        shift = width.bit_length()
        rank_of = self.pairs.get
        token = [*self.single[np.frombuffer(word, np.uint8)].tolist(), -1]
        after, before = [*range(1, n + 1), n], [*range(-1, n)]
        none = NONE << shift
        leaves = [rank_of(a << 20 | b, NONE) << shift | i for i, (a, b) in enumerate(zip(token, token[1:-1], strict=False))]
        tree = [none] * width + leaves + [none] * (width - len(leaves))
        for node in range(width - 1, 0, -1):
            a, b = tree[2 * node], tree[2 * node + 1]
            tree[node] = a if a < b else b

        def put(at, value):
            node = at + width
            tree[node] = value
            while node > 1:
                low = tree[node ^ 1]
                node >>= 1
                value = value if value < low else low
                if tree[node] == value:
                    return
                tree[node] = value

        while tree[1] < none:
            at, rank = tree[1] & (1 << shift) - 1, tree[1] >> shift
            gone = after[at]
            follow = after[gone]
            token[at], after[at], token[gone] = rank, follow, -1
            put(gone, none)
            if follow < n:
                before[follow] = at
                put(at, rank_of(rank << 20 | token[follow], NONE) << shift | at)
            else:
                put(at, none)
            back = before[at]
            if back >= 0:
                put(back, rank_of(token[back] << 20 | rank, NONE) << shift | back)
        return np.array([x for x in token[:n] if x >= 0], "<u4").tobytes()

    @staticmethod
    def _set(tree, row, pos, rank, width):
        node = pos + width
        tree[row, node] = rank << POS_BITS | pos
        step = width
        while step > 1:
            node >>= 1
            step >>= 1
            tree[row, node] = np.minimum(tree[row, 2 * node], tree[row, 2 * node + 1])

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, "<u4").tolist()))

    def decode_all(self, ids: np.ndarray, starts: np.ndarray) -> list[memoryview]:
        """The bytes of runs of ids that start at `starts`, whose last entry is the number of ids."""
        parts = self.flat_bytes.take(pa.array(ids.astype(np.int32)))
        ends = np.frombuffer(parts.buffers()[1], np.int32)[: len(ids) + 1][starts].tolist()
        data = memoryview(parts.buffers()[2]) if parts.buffers()[2] else memoryview(b"")
        return [data[x:y] for x, y in zip(ends, ends[1:], strict=False)]


MARKS = string.punctuation
#: So many different runs of marks are remembered before they are forgotten.
TAILS = 20_000


class PieceCoder:
    """Encodes texts by way of a cache of limited size, without changing any result.

    A pre-token never crosses a single space or a single line feed that stands between two characters other than
    white space, so a text may be cut there and equal pieces need encoding once. Cutting, finding the distinct pieces and
    putting their ids in a row are Arrow's work; a text with any other white space goes through the full pattern.
    A piece that begins a line has a line feed before it, others have none and stand for a space and the piece.
    `encode_words` takes distinct pre-tokens and returns their ids as bytes.
    """

    #: Encodes one text that cannot be cut, where that is not done by way of pre-tokens.
    encode_whole = None

    def __init__(self, pattern: str, encode_words, limit: int = 500_000):
        self.pattern, self.encode_words, self.limit = regex.compile(pattern), encode_words, limit
        self.word: dict[str, bytes] = {}
        self.piece: dict[str, bytes | None] = {}
        self.tails: dict[str, bytes] = {}
        self.feed = b""

    def clear(self) -> None:
        self.word.clear()
        self.piece.clear()
        self.tails.clear()

    def _learn(self, pretokens: set[str]) -> None:
        new = [x for x in pretokens if x not in self.word]
        if len(self.word) + len(new) > self.limit:
            self.word.clear()
            new = list(pretokens)
        self.word.update(zip(new, self.encode_words(new), strict=True))

    def _fill(self, pieces: list[str]) -> None:
        """Ids of pieces, which are distinct, in the cache; None where a piece has white space or nothing in it."""
        new = [x for x in pieces if x not in self.piece]
        if len(self.piece) + len(new) > self.limit:
            self.piece.clear()
            new = pieces
        if not new:
            return
        if not self.feed:
            self.feed = self.encode_words(["\n"])[0]
        self._some([x[1:] for x in new if x[:1] == "\n"], "", "\n", self.feed)
        self._some([x for x in new if x[:1] != "\n"], " ", "", b"")
        self.piece["\n"] = self.feed

    def _some(self, pieces: list[str], lead: str, before: str, feed: bytes) -> None:
        """Put feed and the ids of pieces that stand after `lead` in the cache, under before + piece."""
        cache, tails = self.piece, self.tails
        # Mostly no piece has white space in it, which one look at all of them tells.
        clean = pieces if " ".join(pieces).split() == pieces else [x for x in pieces if x.split() == [x]]
        if len(clean) < len(pieces):
            cache.update(dict.fromkeys(before + x for x in set(pieces).difference(clean)))
        # Letters and the marks after them are two pre-tokens: each is encoded once, whatever it stands beside.
        stems = [x.rstrip(MARKS) for x in clean]
        stems = [stem if stem.isalpha() else x for x, stem in zip(clean, stems, strict=True)]
        new = [x for x in dict.fromkeys(stems) if before + x not in cache]
        ids = self.pieces(new, lead)
        cache.update(zip([before + x for x in new], [feed + x for x in ids] if feed else ids, strict=True))
        ended = [(x, len(stem)) for x, stem in zip(clean, stems, strict=True) if len(stem) < len(x)]
        if len(tails) > TAILS:
            tails.clear()
        strange = list({x[n:] for x, n in ended}.difference(tails))
        tails.update(zip(strange, self.encode_words(strange), strict=True))
        cache.update((before + x, cache[before + x[:n]] + tails[x[n:]]) for x, n in ended)

    def pieces(self, pieces: list[str], lead: str) -> list[bytes]:
        """Ids of pieces without white space, each after `lead`."""
        split = [self.pattern.findall(lead + x) for x in pieces]
        word = dict.fromkeys(x for parts in split for x in parts)
        word = dict(zip(word, self.encode_words(list(word)), strict=True))
        return [word[parts[0]] if len(parts) == 1 else b"".join([word[x] for x in parts]) for parts in split]

    def _whole(self, text: str) -> bytes:
        if self.encode_whole:
            return self.encode_whole(text)
        parts = self.pattern.findall(text)
        self._learn(set(parts))
        return b"".join(map(self.word.__getitem__, parts))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        ids, starts = self.encode_column(pa.array(texts, pa.string()))
        return [ids[a:b].tobytes() for a, b in zip(starts.tolist(), starts[1:].tolist(), strict=False)]

    def encode_column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        # Very many small objects that hold no others: looking for cycles among them takes longer than the work.
        gc.disable()
        try:
            return self._encode_column(texts)
        finally:
            gc.enable()

    def _encode_column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts of an Arrow array (null: empty) one after the other, and where each text's begin, and the end."""
        if isinstance(texts, pa.ChunkedArray):
            texts = texts.combine_chunks()
        texts = pc.fill_null(texts, "")
        lines = pc.binary_join_element_wise("\n", pc.replace_substring(texts, "\n", " \n"), "")
        cut = pc.split_pattern(lines, " ")
        coded = cut.flatten().dictionary_encode()
        ends, codes = cut.offsets.to_numpy().astype(np.int64), coded.indices.to_numpy()
        distinct = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        self._fill(distinct)
        found = list(map(self.piece.__getitem__, distinct))
        found = pa.array(found, pa.binary())
        missing = found.is_null().to_numpy(zero_copy_only=False)
        bare = pc.equal(coded.dictionary, "\n").to_numpy(zero_copy_only=False)
        # An empty line is white space that the cut does not cover, but for a line feed that ends the text.
        odd = missing[codes] | bare[codes]
        last = ends[1:] - 1
        odd[last] = missing[codes[last]]
        whole = np.flatnonzero(np.add.reduceat(odd, ends[:-1]) > 0) if len(texts) else np.empty(0, np.int64)
        values = pc.fill_null(found, b"").take(coded.indices)
        places = np.frombuffer(values.buffers()[1], np.int32)[: len(codes) + 1].astype(np.int64) // 4
        ids = np.frombuffer(values.buffers()[2], "<u4") if values.buffers()[2] else np.empty(0, "<u4")
        starts, stops = places[ends[:-1]] + len(self.feed) // 4, places[ends[1:]]
        if len(whole):
            again = {i: np.frombuffer(self._whole(texts[i].as_py()), "<u4") for i in whole.tolist()}
            parts = [again[i] if i in again else ids[a:b] for i, (a, b) in enumerate(zip(starts.tolist(), stops.tolist(), strict=True))]
            return np.concatenate(parts), np.append(0, np.cumsum([len(x) for x in parts]))
        keep = np.ones(len(ids), bool)
        for k in range(len(self.feed) // 4):
            keep[starts - 1 - k] = False
        return ids[: places[-1]][keep[: places[-1]]] if len(texts) else ids, np.append(0, np.cumsum(stops - starts))


_CODERS: dict[tuple, tuple[Ranks, PieceCoder]] = {}


def coder(path: str, pattern: str) -> tuple[Ranks, PieceCoder]:
    """One per worker process and rank file."""
    if (path, pattern) not in _CODERS:
        with open(path, "rb") as file:
            ranks = Ranks(file)
        _CODERS[path, pattern] = ranks, PieceCoder(
            pattern, lambda words: ranks.encode_words([x.encode() for x in words])
        )
    return _CODERS[path, pattern]


def bpe_round_trip(docs: DataFrame, path: str, pattern: str, keep_ids: bool = False, keep_text: bool = False, forget: bool = False) -> DataFrame:
    """(doc_id, text) -> doc_id, n_tokens, ids_sha256, decoded_sha256, and on demand ids and decoded text.

    One row per input row, in the partitions of docs and without a shuffle. A null text counts as the empty one,
    which has no tokens. path is the rank file, which must be at the same place on every executor.
    forget: a worker knows fewer words and drops them after each task, to leave memory to other operators' tasks.
    """

    def run(batches):
        ranks, pieces = coder(path, pattern)
        pieces.limit = 100_000 if forget else 500_000
        for batch in text_slices(batches, 1 << 20 if forget else 1 << 22):
            ids, starts = pieces.encode_column(batch.column("text"))
            plain = ranks.decode_all(ids, starts)
            bounds = starts.tolist()
            columns = [
                batch.column("doc_id").cast(pa.int64()),
                pa.array(np.diff(starts), pa.int64()),
                pa.array([hashlib.sha256(ids[a:b]).hexdigest() for a, b in zip(bounds, bounds[1:], strict=False)], pa.string()),
                pa.array([hashlib.sha256(x).hexdigest() for x in plain], pa.string()),
            ]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if keep_ids:
                columns.append(pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(ids.view("<i4"))))
                names += ["ids"]
            if keep_text:
                columns.append(pa.array([bytes(x).decode("utf-8", "replace") for x in plain], pa.string()))
                names += ["decoded"]
            yield pa.RecordBatch.from_arrays(columns, names)
        if forget:
            pieces.clear()
        give_back()

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    schema += ", ids array<int>" * keep_ids + ", decoded string" * keep_text
    return docs.select("doc_id", "text").mapInArrow(run, schema)
