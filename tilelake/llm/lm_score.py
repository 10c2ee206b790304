"""Language-model scores: causal self-attention over subword ids, trained in numpy.

Tokens are words and one end per text; a word is the run of subword ids that spells it after a space. Self-attention over
the words before, each the mean of its subwords' vectors, predicts the ids of the next word one after the other:

* the first by a softmax over clusters of subwords that begin words (the end of the text is one), and the subword's share
  in its cluster;
* each later one by the word's end or, if it goes on, a mixture whose weight attention sets too: a softmax over clusters
  of subwords that go on, and what the subword before is followed by in the corpus.

Within a cluster of first subwords the spelling shares its mass with the corpus' counts of whole words: a share lambda
(one minus the share of words seen once) goes to the words by their counts, the rest to the spelling. So each step is a
proper distribution, and the score the log probability of the text's ids.

Gathered over all training texts: counts of every word, and from them of every step from subword to subword; all their
words as numbers, parted into windows, so that each word stands in one. A mixture of classes is fitted to all windows
by passes of EM; a subword's vector is its affinity to each class, and clusters are a class and a range of frequency.
The attention's weights are trained on all windows, each word foretold once from those before it, by steps on parts of them whose results are averaged. So what is
learned grows with the corpus. Sent to workers are words of at least one in 2^20 of all tokens and steps of at least one
in 2^21 of all steps, which bounds them; other words meet their counts in a join and score by the same formula, and the
mass of rarer steps goes to the back-off.
"""

from __future__ import annotations

import contextlib
import ctypes
import functools
import math
import zlib
from dataclasses import dataclass

import numpy as np
from tilelake import _tokenizer_assets
import pyarrow as pa
import tiktoken
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilelake.llm.byte_bpe import coder
from tilelake.llm.common import durable, give_back, text_slices, words_of_column

CLASSES, BINS, LATER_BINS = 16, 8, 2
FIRSTS, LATERS = CLASSES * BINS + 1, CLASSES * LATER_BINS
WINDOW, STRIDE = 32, 24
#: Training texts are coded in rows of about so many bytes.
SLICE = 1 << 23
CODED = ["h", "windows", "bytes", "distinct", "words", "ids", "sizes", "codes", "lengths"]
BLOBS = CODED[5:]
#: Words and steps of smaller shares than one in these are not sent to workers.
WORD_SHARE, STEP_SHARE = 1 << 20, 1 << 21
#: About as many windows are where EM starts from, and it goes so many times over all windows.
SEEDS, PASSES = 2000, 4
#: Windows of a part, on which a worker makes steps of its own, times over (half of) the windows, and the least steps of a part.
PART, ROUNDS, LEAST_STEPS, BATCH = 16_384, 2, 150, 64
END = b"\n"  # no word holds a line feed
ALPHA = 0.1
HAPAX = 1 << 40


def held_out(doc_id) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 10 == 0


def words_of(text: bytes | None) -> list[bytes]:
    return (text or b"").lower().split()


# ---- spelling ------------------------------------------------------------------------------------------------------


@functools.cache
def library(ranks: str) -> tuple[tiktoken.Encoding, np.ndarray]:
    """The rank file's tokenizer, one per worker process, and for each id whether its bytes begin with a space."""
    table = coder(ranks, _tokenizer_assets.PATTERN)[0]
    coding = tiktoken.Encoding("words", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table.ranks, special_tokens={})
    return coding, np.array([x[:1] == b" " for x in table.bytes_of])


def subwords(ranks: str) -> int:
    return len(coder(ranks, _tokenizer_assets.PATTERN)[0].bytes_of)


def spelled(ranks: str, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Subword numbers of words one after the other (id + 1; END is one number above all), and how many each word has."""
    coding, leads = library(ranks)
    text = [w.decode("utf-8", "replace") for w in words]
    # Words that hold white space beyond ASCII (or none but it) are spelled one by one, and END is no text.
    odd = [i for i, x in enumerate(text) if x.split() != [x]]
    own = {i: [len(leads)] if words[i] == END else coding.encode_ordinary(" " + text[i]) for i in odd}
    for i in odd:
        text[i] = "a"
    ids = np.array(coding.encode_ordinary(" " + " ".join(text)) if text else [], np.int64)
    # A space starts a pre-token and stands nowhere else, so each word begins where a token does with a space.
    first = np.flatnonzero(leads[ids])
    if len(first) != len(words):
        raise ValueError("these ranks join a space with what stands before it")
    if odd:
        parts = np.split(ids, first[1:])
        for i, x in own.items():
            parts[i] = np.array(x, np.int64)
        return np.concatenate(parts) + 1, np.array([len(x) for x in parts], np.int64)
    return ids + 1, np.diff(np.append(first, len(ids)))


# ---- what is gathered from the corpus ----------------------------------------------------------------------------


def hold_memory() -> None:
    """Let this worker reuse up to 64 MB that it has freed: arrays of a step are made anew many times a second, and the
    system's own way fetches their pages from it each time. give_back() returns them after the task."""
    with contextlib.suppress(OSError, AttributeError):  # only that C library has the call
        libc = ctypes.CDLL("libc.so.6")
        libc.mallopt(-3, 1 << 25)  # M_MMAP_THRESHOLD
        libc.mallopt(-1, 1 << 26)  # M_TRIM_THRESHOLD


def packed_ints(a: np.ndarray) -> bytes:
    a = np.ascontiguousarray(a, "<i4")
    return len(a).to_bytes(8, "little") + pa.compress(a, codec="zstd", asbytes=True)


def unpacked_ints(x: bytes) -> np.ndarray:
    n = 4 * int.from_bytes(x[:8], "little")
    return np.frombuffer(pa.decompress(x[8:], n, codec="zstd", asbytes=True), "<i4") if n else np.empty(0, np.int32)


def coded_texts(docs: DataFrame, ranks: str) -> DataFrame:
    """All words of all training texts, a row for each run of texts with about SLICE bytes: h (a hash of the row), windows,
    words (the distinct ones, divided by line feeds, END last), ids and sizes (their subword numbers, and how many each has),
    codes (the place in `words` of each word in turn, END after each text) and lengths (words of each text, END included)."""

    def run(batches):
        for batch in text_slices(batches, SLICE):
            learn = np.array([not held_out(x) for x in batch.column("doc_id").to_pylist()], bool)
            batch = batch.filter(pa.array(learn))
            if not batch.num_rows:
                continue
            codes, sizes, words = words_of_column(batch.column("text"))
            lengths = sizes + 1
            ends = np.cumsum(lengths) - 1
            own = np.full(int(lengths.sum()), len(words))
            inner = np.ones(len(own), bool)
            inner[ends] = False
            own[inner] = codes
            flat, each = spelled(ranks, [*words, END])
            joined = b"\n".join(words)
            blobs = [pa.compress(joined, codec="zstd", asbytes=True), *map(packed_ints, (flat, each, own, lengths))]
            h = xxhash.xxh64_intdigest(b"".join(blobs)) >> 1
            rows = [h, int((-(-lengths // WINDOW)).sum()), len(joined), len(words), *blobs]
            kinds = [pa.int64()] * 4 + [pa.binary()] * 5
            yield pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip(rows, kinds, strict=True)], CODED)
        give_back()

    return docs.select("doc_id", "text").mapInArrow(run, ", ".join(f"{n} long" for n in CODED[:4]) + "".join(f", {n} binary" for n in CODED[4:]))


def word_counts(coded: DataFrame) -> DataFrame:
    """word (binary), c over all training texts, END once for each text."""

    def run(batches):
        for batch in batches:
            for n, size, blob, codes in zip(*(batch.column(c).to_pylist() for c in ("bytes", "distinct", "words", "codes")), strict=True):
                words = pa.decompress(blob, n, codec="zstd", asbytes=True).split(b"\n") if size else []
                counts = np.bincount(unpacked_ints(codes), minlength=size + 1)
                yield pa.RecordBatch.from_arrays([pa.array([*words, END], pa.binary()), pa.array(counts, pa.int64())], ["word", "c"])
        give_back()

    parts = coded.select("bytes", "distinct", "words", "codes").mapInArrow(run, "word binary, c long")
    return parts.groupBy("word").agg(F.sum("c").alias("c"))


def steps_of(counts: DataFrame, ranks: str) -> DataFrame:
    """pair (number before << 20 | number), c: steps of subwords within words; 0 before a word and after it, and under
    HAPAX | number how many words that begin with it were seen once. The end of a text is no word."""

    def run(batches):
        for batch in batches:
            flat, sizes = spelled(ranks, words := batch.column("word").to_pylist())
            c = batch.column("c").to_numpy()
            last = np.cumsum(sizes) - 1
            first = last - sizes + 1
            before = np.roll(flat, 1)
            before[first] = 0
            word = np.array([w != END for w in words], bool)
            inside = np.repeat(word, sizes)
            once = word & (c == 1)
            key = np.concatenate((before[inside] << 20 | flat[inside], flat[last][word] << 20, HAPAX | flat[first][once]))
            n = np.concatenate((np.repeat(c, sizes)[inside], c[word], c[once]))
            distinct, place = np.unique(key, return_inverse=True)
            sums = np.bincount(place, n, len(distinct)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(distinct, pa.int64()), pa.array(sums)], ["pair", "c"])

    return counts.mapInArrow(run, "pair long, c long").groupBy("pair").agg(F.sum("c").alias("c"))


@dataclass
class Coded:
    """A row of coded_texts: subword numbers of its distinct words, its words in turn, and windows that part them.

    A window has up to WINDOW words of one text, END too; each word of each text is in one window."""

    flat: np.ndarray
    sizes: np.ndarray
    word: np.ndarray
    start: np.ndarray  # of each window: its first word
    length: np.ndarray
    begins: np.ndarray  # whether it begins its text


def windows_of(ids: bytes, sizes: bytes, codes: bytes, lengths: bytes) -> Coded:
    lengths = unpacked_ints(lengths).astype(np.int64)
    n = -(-lengths // WINDOW)
    order = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    start = np.repeat(np.cumsum(lengths) - lengths, n) + order * WINDOW
    length = np.minimum(WINDOW, np.repeat(lengths, n) - order * WINDOW)
    return Coded(unpacked_ints(ids), unpacked_ints(sizes), unpacked_ints(codes), start, length, order == 0)


def mixed(h: int, n: int) -> np.ndarray:
    """A 32-bit hash of each window of a row."""
    x = np.arange(n, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(h)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return (x >> np.uint64(32)).astype(np.int64)


def flat_ids(blobs: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(blobs), "<i4"), np.array([len(x) // 4 for x in blobs], np.int64)


def posteriors(log_p: np.ndarray, prior: np.ndarray, own: Coded) -> np.ndarray:
    by_word = np.add.reduceat(log_p[own.flat], np.cumsum(own.sizes) - own.sizes, axis=0)
    joint = np.add.reduceat(by_word[own.word], own.start, axis=0) + np.log(prior)
    return np.exp(joint - log_sum(joint)[:, None])


def class_sums(post: np.ndarray, own: Coded, size: int) -> np.ndarray:
    """(subwords, CLASSES): posteriors of the windows, summed over the places where each subword stands in them."""
    out = np.empty((size, post.shape[1]))
    owner = np.repeat(np.arange(len(own.length)), own.length)
    for k in range(post.shape[1]):
        by_word = np.bincount(own.word, np.ascontiguousarray(post[:, k])[owner], len(own.sizes))
        out[:, k] = np.bincount(own.flat, np.repeat(by_word, own.sizes), size)
    return out


def class_probabilities(by_class: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """log p(subword | class), the classes' shares, and p(subword), from counts (subwords, classes)."""
    alone = (by_class.sum(1) + 0.1) / (by_class.sum() + 0.1 * len(by_class))
    total = by_class.sum(0)
    p = (by_class + 20 * alone[:, None]) / (total + 20)
    return np.log(p).astype(np.float32), (total + 1) / (total + 1).sum(), alone


def first_classes(windows: list[bytes], size: int, tries: int = 3, rounds: int = 12, known: int = 2000) -> np.ndarray:
    """Counts (subwords, classes) from EM on a few windows, started from windows drawn far apart; the likeliest try."""
    flat, sizes = flat_ids(windows)
    if not len(sizes):
        return np.ones((size, CLASSES))
    total = np.bincount(flat, minlength=size)
    column = np.full(size, -1)
    common = np.argsort(-total, kind="stable")[:known]
    column[common] = np.arange(len(common))
    owner = np.repeat(np.arange(len(sizes)), sizes)
    use = column[flat] >= 0
    table = np.zeros((len(sizes), len(common)), np.float32)
    np.add.at(table, (owner[use], column[flat[use]]), 1)
    share = np.sqrt(table / np.maximum(1, table.sum(1, keepdims=True)))
    rng, best = np.random.default_rng(17), (-np.inf, None)
    for _ in range(tries):
        seeds, near = [int(rng.integers(len(table)))], np.full(len(table), np.inf)
        for _ in range(CLASSES - 1):
            near = np.minimum(near, ((share - share[seeds[-1]]) ** 2).sum(1)) + 1e-9
            seeds.append(int(rng.choice(len(table), p=near / near.sum())))
        post = np.exp(30 * (share @ share[seeds].T))
        post /= post.sum(1, keepdims=True)
        for _ in range(rounds):
            mass = post.T @ table + 0.05
            joint = table @ np.log(mass / mass.sum(1, keepdims=True)).T + np.log(post.mean(0) + 1e-9)
            likely = log_sum(joint)
            post = np.exp(joint - likely[:, None])
        if likely.sum() > best[0]:
            best = (likely.sum(), post)
    return np.stack([np.bincount(flat, best[1][owner, k], size) for k in range(CLASSES)], 1)


def fitted_classes(coded: DataFrame, size: int, n_windows: int) -> np.ndarray:
    """Counts (subwords, classes) by EM over all windows; shares are rounded to 1/1024, so that sums are exact."""
    share = int(min(1.0, SEEDS / max(1, n_windows)) * (1 << 32))

    def seeds(batches):
        for batch in batches:
            for h, *row in zip(*(batch.column(c).to_pylist() for c in ("h", *BLOBS)), strict=True):
                own = windows_of(*row)
                by_word = np.split(own.flat, np.cumsum(own.sizes)[:-1])
                some = np.flatnonzero(mixed(h, len(own.start)) < share).tolist()
                ids = [np.concatenate([by_word[i] for i in own.word[own.start[p] : own.start[p] + own.length[p]].tolist()]).astype("<i4").tobytes() for p in some]
                yield pa.RecordBatch.from_arrays([pa.array([h] * len(some), pa.int64()), pa.array(some, pa.int64()), pa.array(ids, pa.binary())], ["h", "place", "ids"])

    rows = coded.select("h", *BLOBS)
    by_class = first_classes([bytes(r["ids"]) for r in sorted(rows.mapInArrow(seeds, "h long, place long, ids binary").collect())], size)
    names = [f"k{k}" for k in range(CLASSES)]
    for _ in range(PASSES):
        log_p, prior, _ = class_probabilities(by_class)

        def run(batches, log_p=log_p, prior=prior):
            hold_memory()
            sums = 0
            for batch in batches:
                for row in zip(*(batch.column(c).to_pylist() for c in BLOBS), strict=True):
                    own = windows_of(*row)
                    sums = sums + class_sums(np.rint(1024 * posteriors(log_p, prior, own)), own, size)
            if np.ndim(sums):
                some = np.flatnonzero(sums.any(1))
                yield pa.RecordBatch.from_arrays([pa.array(some), *(pa.array(sums[some, k].astype(np.int64)) for k in range(CLASSES))], ["id", *names])
            give_back()

        parts = coded.select(*BLOBS).mapInArrow(run, "id long" + "".join(f", {n} long" for n in names))
        got = parts.groupBy("id").agg(*[F.sum(n).alias(n) for n in names]).toArrow()
        by_class = np.zeros((size, CLASSES))
        by_class[got.column("id").to_numpy()] = np.stack([got.column(n).to_numpy() for n in names], 1) / 1024
    return by_class


# ---- the model ---------------------------------------------------------------------------------------------------


def binned(counts: np.ndarray, classes: np.ndarray, members: np.ndarray, bins: int) -> np.ndarray:
    """Cluster of each member subword: its class, and the range of its frequency there (ranges have equal mass)."""
    out = np.zeros(len(counts), np.int64)
    for k in range(CLASSES):
        own = np.flatnonzero(members & (classes == k))
        own = own[np.argsort(-counts[own], kind="stable")]
        mass = counts[own] + 0.5
        before = np.cumsum(mass) - mass
        out[own] = k * bins + np.minimum(bins - 1, (bins * before / max(1e-9, mass.sum())).astype(np.int64))
    return out


@dataclass
class Language:
    """What is known of subwords, arrays over their numbers (0 is none, the last is the end of a text)."""

    ranks: str
    vectors: np.ndarray  # (subwords, CLASSES)
    first: np.ndarray  # cluster of a subword that begins a word
    log_first: np.ndarray  # log of its share there
    later: np.ndarray  # cluster of a subword that goes on
    p_later: np.ndarray  # its share there
    p_end: np.ndarray  # chance that the word ends after a subword
    pairs: np.ndarray  # sorted keys of listed steps
    p_pair: np.ndarray  # chance of a listed step, if the word goes on
    back: np.ndarray  # mass that the steps of a subword that are not listed share
    alone: np.ndarray  # chance of a later subword whatever is before
    first_mass: np.ndarray  # (FIRSTS,): words of a cluster
    later_mass: np.ndarray
    known_share: np.ndarray  # (FIRSTS,): lambda

    def step(self, before: np.ndarray, number: np.ndarray) -> np.ndarray:
        """Chance of each number after another within a word that goes on."""
        key = before << 20 | number
        out = self.back[before] * self.alone[number]
        if len(self.pairs):
            at = np.minimum(np.searchsorted(self.pairs, key), len(self.pairs) - 1)
            hit = self.pairs[at] == key
            out[hit] = self.p_pair[at[hit]]
        return out


def language(ranks: str, size: int, leads: np.ndarray, by_class: np.ndarray, steps: DataFrame, texts: int) -> Language:
    """From class counts of subwords, and the steps between them; no more than a row for each subword or listed step
    comes to the driver."""
    log_p, prior, alone = class_probabilities(by_class)
    vectors = np.clip(log_p - np.log(alone)[:, None], -3, 3).astype(np.float32)
    classes = (log_p + np.log(prior)).argmax(1)
    before, after = F.shiftright("pair", 20).alias("i"), (F.col("pair").bitwiseAND((1 << 20) - 1)).alias("i")

    def table(rows: DataFrame, *columns) -> list[np.ndarray]:
        got, out = rows.toArrow(), []
        for c in columns:
            a = np.zeros(size)
            a[got.column("i").to_numpy()] = got.column(c).to_numpy()
            out.append(a)
        return out

    words = steps.where(F.col("pair") < HAPAX)
    going = words.where("pair >= 1048576 and (pair & 1048575) <> 0")
    (starts,) = table(words.where("pair < 1048576").select(after, "c"), "c")
    (hapax,) = table(steps.where(F.col("pair") >= HAPAX).select(after, "c"), "c")
    (ends,) = table(words.where("pair >= 1048576 and (pair & 1048575) = 0").select(before, "c"), "c")
    n, t = table(going.groupBy(before).agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("t")), "n", "t")
    (into,) = table(going.groupBy(after).agg(F.sum("c").alias("n")), "n")
    listed = going.where(F.col("c") * STEP_SHARE >= int(into.sum())).toArrow().sort_by("pair")
    keys, c = listed.column("pair").to_numpy(), listed.column("c").to_numpy().astype(float)

    first = binned(starts, classes, leads, BINS)
    first[-1] = FIRSTS - 1
    starts[-1] = texts
    members = leads.copy()
    members[-1] = True
    mass = np.bincount(first[members], starts[members] + 0.5, FIRSTS)
    tokens, once = (np.bincount(first[members], x[members], FIRSTS) for x in (starts, hapax))
    later = binned(into, classes, ~members, LATER_BINS)
    later_mass = np.bincount(later[~members], into[~members] + 0.5, LATERS)
    everywhere = np.where(members, 0, into + 0.5)
    everywhere[0] = 0
    everywhere /= everywhere.sum()
    # Of n steps from a subword to t others the share t / (n + t) backs off, and that of steps that are not listed.
    rest = n - np.bincount(keys >> 20, c, size) + np.maximum(1, t)
    total = n + np.maximum(1, t)
    back = rest / total
    return Language(
        ranks, vectors, first, np.log((starts + 0.5) / np.maximum(1e-9, mass[first])), later, (into + 0.5) / np.maximum(1e-9, later_mass[later]),
        (ends + 0.5) / (ends + n + 1), keys, c / total[keys >> 20] + back[keys >> 20] * everywhere[keys & (1 << 20) - 1], back, everywhere,
        tokens, later_mass, np.clip(1 - (once + 0.5) / (tokens + 1), 0.02, 0.999),
    )


@dataclass
class Spelling:
    """Arrays over words: input vector, first cluster, log of the first subword's share and the last one's end, and how
    many later subwords it has; over those in turn: cluster, chances by cluster and by the step, both of going on."""

    vectors: np.ndarray
    first: np.ndarray
    log_fixed: np.ndarray
    n_later: np.ndarray
    later: np.ndarray
    by_cluster: np.ndarray
    by_step: np.ndarray


def spelling(known: Language, flat: np.ndarray, sizes: np.ndarray) -> Spelling:
    last = np.cumsum(sizes) - 1
    first = last - sizes + 1
    vectors = np.add.reduceat(known.vectors[flat], first, axis=0) / sizes[:, None].astype(np.float32) if len(sizes) else np.empty((0, CLASSES), np.float32)
    is_end = flat[last] == len(known.first) - 1
    fixed = known.log_first[flat[first]] + np.where(is_end, 0.0, np.log(known.p_end[flat[last]]))
    on = np.ones(len(flat), bool)
    on[first] = False
    number, before = flat[on], flat[np.flatnonzero(on) - 1]
    going = 1 - known.p_end[before]
    return Spelling(
        vectors, known.first[flat[first]].astype(np.int16), fixed.astype(np.float32), (sizes - 1).astype(np.int32), known.later[number].astype(np.int16),
        (going * known.p_later[number]).astype(np.float32), (going * known.step(before, number)).astype(np.float32),
    )


def log_sum(a: np.ndarray) -> np.ndarray:
    """log(sum(exp(a))) over the last axis."""
    top = a.max(axis=-1)
    return top + np.log(np.exp(a - top[..., None]).sum(axis=-1))


def log_sum_fast(a: np.ndarray) -> np.ndarray:
    """log_sum of a matrix, by a product with ones; where that overflows or vanishes, the careful way."""
    with np.errstate(over="ignore", divide="ignore"):
        out = np.log(np.exp(a) @ np.ones(a.shape[1], a.dtype))
    return out if np.isfinite(out).all() else log_sum(a)


def softmax(a: np.ndarray) -> np.ndarray:
    """Over the last axis of a matrix, in an array of its own."""
    if a.size and (a.max() > 60 or a.min() < -60):  # else no exponential can overflow, nor all of a row vanish
        a = a - a.max(axis=1, keepdims=True)
    out = np.exp(a)
    out /= (out @ np.ones(out.shape[1], out.dtype))[:, None]
    return out


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-x))


_MASK = np.where(np.tri(WINDOW, dtype=bool), np.float32(0), np.float32(-1e9))
_DISTANCE = np.clip(np.subtract.outer(np.arange(WINDOW), np.arange(WINDOW)), 0, WINDOW - 1)
SHAPES = {n: (CLASSES, CLASSES) for n in ("Wq", "Wk", "Wv", "Wr")} | {
    "Wo": (CLASSES, FIRSTS + LATERS + 1), "b": (FIRSTS + LATERS + 1,), "near": (WINDOW,), "start": (CLASSES,),
}


def initial_weights(known: Language, seed: int = 5) -> dict[str, np.ndarray]:
    """Attention begins as the mean of the words before, and an output as its class and its share in the corpus."""
    rng = np.random.default_rng(seed)
    w = {n: (0.1 * rng.normal(size=s)).astype(np.float32) for n, s in SHAPES.items()}
    w["Wv"] += np.eye(CLASSES, dtype=np.float32)
    for k in range(CLASSES):
        w["Wo"][k, k * BINS : (k + 1) * BINS] += 2
        w["Wo"][k, FIRSTS + k * LATER_BINS : FIRSTS + (k + 1) * LATER_BINS] += 1
    masses = [np.log((m + 1) / (m + 1).sum()) for m in (known.first_mass, known.later_mass)]
    w["b"][:] = np.concatenate((*masses, [2.0]))
    w["near"][:] = 0
    return w


def attend(w: dict, x: np.ndarray, last: int = WINDOW):
    """Masked self-attention of a batch of windows, asked for their `last` places; h is what outputs are made from."""
    asking = x[:, -last:]
    q, k, v = asking @ w["Wq"], x @ w["Wk"], x @ w["Wv"]
    s = q @ k.transpose(0, 2, 1)
    s += (w["near"][_DISTANCE] + _MASK)[-last:]
    if s.size and s.max() > 60:  # else no exponential can overflow
        s -= s.max(axis=2, keepdims=True)
    np.exp(s, out=s)
    s /= s @ np.ones((WINDOW, 1), s.dtype)
    return q, k, v, s, s @ v + asking @ w["Wr"]


def gradients(w: dict, x: np.ndarray, real: np.ndarray, first: np.ndarray, spot: np.ndarray, later: np.ndarray, by_cluster: np.ndarray, by_step: np.ndarray):
    """Mean negative log probability of the targets, gradients of the weights, and of the inputs.

    x (batch, WINDOW, CLASSES); real and first (batch, WINDOW): whether there is a target, and its first cluster. For each
    later subword of a target: its place (spot, counted through the batch), its cluster, and its chances.
    """
    q, k, v, s, h = attend(w, x)
    flat = h.reshape(-1, CLASSES)
    out = flat @ w["Wo"] + w["b"]
    n = max(1, int(real.sum()))
    d_out = np.zeros_like(out)
    places = np.flatnonzero(real.ravel())
    p = softmax(out[:, :FIRSTS])
    goal = first.ravel()[places]
    loss = -np.log(p[places, goal]).sum()
    if len(places) < len(p):
        p[~real.ravel()] = 0
    d_out[:, :FIRSTS] = p
    d_out[places, goal] -= 1
    if len(spot):
        # Subwords of one place share its softmax, and what they ask of it is summed up first.
        asked = np.flatnonzero(np.bincount(spot, minlength=len(out)))
        of = np.zeros(len(out), np.int64)
        of[asked] = np.arange(len(asked))
        of = of[spot]
        pc = softmax(out[asked, FIRSTS:-1])
        gate = sigmoid(out[asked, -1])[of]
        by_att = (1 - gate) * pc[of, later] * by_cluster
        both = gate * by_step + by_att
        loss -= np.log(both).sum()
        share = by_att / both
        pc *= np.bincount(of, share, len(asked)).astype(pc.dtype)[:, None]
        pc -= np.bincount(of * LATERS + later, share, pc.size).reshape(pc.shape)
        d_out[asked, FIRSTS:-1] = pc
        d_out[asked, -1] = np.bincount(of, gate - (1 - share), len(asked))
    d_out /= n
    grad = {"Wo": flat.T @ d_out, "b": d_out.sum(0)}
    dh = (d_out @ w["Wo"].T).reshape(h.shape)
    flat_of = lambda y: y.reshape(-1, y.shape[-1])
    grad["Wr"] = flat_of(x).T @ flat_of(dh)
    dv = s.transpose(0, 2, 1) @ dh
    da = dh @ v.transpose(0, 2, 1)
    ds = s * (da - (da * s).sum(axis=2, keepdims=True))
    grad["near"] = np.bincount(_DISTANCE.ravel(), (ds.sum(0) * (_MASK == 0)).ravel(), WINDOW)
    dq, dk = ds @ k, ds.transpose(0, 2, 1) @ q
    for name, d in (("Wq", dq), ("Wk", dk), ("Wv", dv)):
        grad[name] = flat_of(x).T @ flat_of(d)
    dx = dq @ w["Wq"].T + dk @ w["Wk"].T + dv @ w["Wv"].T + dh @ w["Wr"].T
    return float(loss / n), grad, dx


def train_part(known: Language, w: dict, rows: list[tuple[Coded, np.ndarray]], rate: float = 0.01, seed: int = 3) -> tuple[dict, list[float]]:
    """Weights after steps on the windows of one part (of each row of coded texts some), and the loss of each step."""
    spell = [spelling(known, own.flat.astype(np.int64), own.sizes.astype(np.int64)) for own, _ in rows]
    words = np.cumsum([0] + [len(own.sizes) for own, _ in rows])
    tokens = np.cumsum([0] + [len(own.word) for own, _ in rows])
    spell = Spelling(*(np.concatenate(c) for c in zip(*(vars(x).values() for x in spell), strict=True)))
    word = np.concatenate([own.word + n for (own, _), n in zip(rows, words, strict=False)])
    start = np.concatenate([own.start[some] + n for (own, some), n in zip(rows, tokens, strict=False)])
    length, begin = (np.concatenate([x[some] for x, some in zip(c, (r[1] for r in rows), strict=True)]) for c in ([r[0].length for r in rows], [r[0].begins for r in rows]))
    later_end = np.cumsum(spell.n_later, dtype=np.int64)
    rng, w = np.random.default_rng(seed), dict(w)
    moment = {n: [np.zeros_like(a), np.zeros_like(a)] for n, a in w.items()}
    losses, order, along = [], np.empty(0, np.int64), np.arange(WINDOW)
    steps = max(LEAST_STEPS, -(-len(start) // BATCH))
    for step in range(1, steps + 1):
        if len(order) < BATCH:
            order = np.concatenate((order, rng.permutation(len(start))))
        picks, order = order[:BATCH], order[BATCH:]
        real = along < length[picks, None]
        at = np.where(real, start[picks, None] + along, 0)
        target = word[at]
        # A word is foretold from those before it; the first of a text from the start.
        x = spell.vectors[word[np.maximum(at - 1, 0)]]
        begins = np.zeros(real.shape, bool)
        begins[:, 0] = begin[picks]
        x[begins] = w["start"]
        target = target.ravel()
        m = np.where(real.ravel(), spell.n_later[target], 0)
        ends = np.cumsum(m)
        spot = np.repeat(np.arange(len(m)), m)
        place = np.repeat(later_end[target] - ends, m) + np.arange(ends[-1])
        loss, grad, dx = gradients(w, x, real, spell.first[target].reshape(real.shape), spot, spell.later[place], spell.by_cluster[place], spell.by_step[place])
        grad["start"] = dx[begins].sum(0)
        losses.append(loss)
        slow = rate * min(1.0, 2 * (1 - step / (steps + 1)))
        for name, g in grad.items():
            m1, m2 = moment[name]
            m1 += 0.1 * (g - m1)
            m2 += 0.01 * (g * g - m2)
            w[name] = (w[name] - slow * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return w, losses


def packed(w: dict) -> np.ndarray:
    return np.concatenate([w[n].ravel() for n in SHAPES])


def unpacked(a: np.ndarray) -> dict[str, np.ndarray]:
    ends = np.cumsum([int(np.prod(s)) for s in SHAPES.values()])
    return {n: x.reshape(s).astype(np.float32) for (n, s), x in zip(SHAPES.items(), np.split(a, ends[:-1]), strict=True)}


def trained(known: Language, coded: DataFrame, n_windows: int) -> dict[str, np.ndarray]:
    """Rounds over the windows: parts are trained each on its own from the same weights, which are then averaged.

    Every window has one round, by its hash; every row of coded texts a task, where rows are put together to parts. Averages
    are taken in 64 groups before the driver's.
    """
    w = initial_weights(known)
    if not n_windows:
        return w
    parts = -(-n_windows // (PART * ROUNDS))
    shared = coded.sparkSession.sparkContext.broadcast(known)
    rows = coded.select(F.pmod(F.xxhash64("h"), F.lit(parts)).cast("int").alias("part"), "h", *BLOBS)
    for k in range(ROUNDS):

        def run(batches, w=w, k=k):
            hold_memory()
            held, slot = [], 0

            def done():
                n = sum(len(some) for _, some in held)
                got = packed(train_part(shared.value, w, held)[0]).astype(np.float64) * n
                return pa.RecordBatch.from_arrays([pa.array([slot % 64], pa.int32()), pa.array([n], pa.int64()), pa.array([got.tobytes()], pa.binary())], ["slot", "n", "w"])

            for batch in batches:
                for slot, h, *row in zip(*(batch.column(c).to_pylist() for c in ("part", "h", *BLOBS)), strict=True):
                    own = windows_of(*row)
                    some = np.flatnonzero(mixed(h + 1, len(own.start)) % ROUNDS == k)
                    if len(some):
                        held.append((own, some))
                    if sum(len(x) for _, x in held) >= PART:
                        yield done()
                        held = []
            if held:
                yield done()
            held = []
            give_back()

        def merged(table):
            total = sum(np.frombuffer(x, np.float64) for x in sorted(table.column("w").to_pylist()))
            return pa.table({"n": [sum(table.column("n").to_pylist())], "w": pa.array([total.tobytes()], pa.binary())})

        own = rows.repartition(parts, "part").sortWithinPartitions("part", "h")
        got = own.mapInArrow(run, "slot int, n long, w binary").groupBy("slot").applyInArrow(merged, "n long, w binary").collect()
        if got:
            w = unpacked(sum(np.frombuffer(bytes(r["w"]), np.float64) for r in sorted(got)) / sum(r["n"] for r in got))
    return w


@dataclass
class Model:
    known: Language
    weights: dict[str, np.ndarray]
    frequent: dict[bytes, int]  # row in counts
    counts: np.ndarray
    total: int
    vocabulary: int

    @property
    def norm(self) -> float:
        return math.log10(self.total + ALPHA * (self.vocabulary + 1))

    def __post_init__(self):
        self._rows: dict[bytes, int] = {}
        self._words = None

    def __getstate__(self):
        return self.__dict__ | {"_rows": {}, "_words": None}

    def look_up(self, words: list[bytes], limit: int = 400_000) -> np.ndarray:
        """Rows of distinct words in the worker's table; they stay valid until the next call."""
        missing = set(words).difference(self._rows)
        if missing and (self._words is None or len(self._rows) + len(missing) > limit):
            self._rows.clear()
            self._words, missing = None, set(words)
        if missing:
            new, parts = list(missing), [self._words] if self._words else []
            for at in range(0, len(new), 20_000):
                some = new[at : at + 20_000]
                spell = spelling(self.known, *spelled(self.known.ranks, some))
                parts.append((spell, np.array([self.frequent.get(x, -1) for x in some], np.int64)))
            fields = [np.concatenate(c) for c in zip(*([*vars(p[0]).values()] for p in parts), strict=True)]
            self._words = Spelling(*fields), np.concatenate([p[1] for p in parts])
            self._rows.update(zip(new, range(len(self._rows), len(self._rows) + len(new)), strict=True))
        return np.fromiter(map(self._rows.__getitem__, words), np.int64, len(words))

    def score(self, codes: np.ndarray, sizes: np.ndarray, words: list[bytes]):
        """For each token of the texts in turn, END included: its row in `counts` or -1, its word's number (that of END is
        len(words)), log probabilities of its first cluster and, given that, of its spelling, and the cluster."""
        rows = self.look_up([*words, END])
        spell, frequent = self._words
        sizes = sizes + 1
        ends = np.cumsum(sizes)
        word = np.full(int(ends[-1]) if len(ends) else 0, len(words), np.int64)
        inner = np.ones(len(word), bool)
        inner[ends - 1] = False
        word[inner] = codes
        row = rows[word]
        starts = ends - sizes
        log_first, log_spell = np.zeros(len(row), np.float32), np.zeros(len(row), np.float32)
        if not len(row):
            return frequent[row], word, log_first, log_spell, spell.first[row]
        later_end = np.cumsum(spell.n_later, dtype=np.int64)
        # Windows of a text start every STRIDE words; the first scores all of its words, others their last STRIDE.
        more = np.maximum(0, -(-(sizes - WINDOW) // STRIDE))
        text = np.repeat(np.arange(len(sizes)), more + 1)
        order = np.arange(len(text)) - np.repeat(np.cumsum(more + 1) - more - 1, more + 1)
        begin = order * STRIDE
        w = self.weights
        # The biases are a row of the weights, for inputs that end in a one.
        both = np.concatenate((w["Wo"], w["b"][None])).astype(np.float32)
        to_first, to_later, to_gate = (np.ascontiguousarray(both[:, a:b]) for a, b in ((0, FIRSTS), (FIRSTS, -1), (-1, None)))
        log_fixed, n_later, firsts = spell.log_fixed[row], spell.n_later[row], spell.first[row]
        after_last = later_end[row]
        groups = [(np.flatnonzero(order == 0), WINDOW), (np.flatnonzero(order), STRIDE)]
        for some, last in [(g[at : at + 128], last) for g, last in groups for at in range(0, len(g), 128)]:
            place = begin[some, None] + np.arange(WINDOW)
            inside = place < sizes[text[some], None]
            index = np.where(inside, starts[text[some], None] + place, 0)
            inputs = spell.vectors[row[np.maximum(index - 1, 0)]]
            inputs[place == 0] = w["start"]
            new = inside[:, -last:]
            h = attend(w, inputs, last)[-1][new]
            index = index[:, -last:][new]
            h = np.concatenate((h, np.ones((len(h), 1), h.dtype)), axis=1)
            a = h @ to_first
            log_first[index] = a[np.arange(len(index)), firsts[index]] - log_sum_fast(a)
            n = n_later[index]
            total = log_fixed[index]
            which = np.flatnonzero(n)
            if len(which):
                h = h[which]
                c = h @ to_later
                gate = sigmoid(h @ to_gate)[:, 0]
                m = n[which]
                ends_ = np.cumsum(m)
                longer = int(ends_[-1])
                at = np.repeat(after_last[index[which]] - ends_, m) + np.arange(longer)
                of = np.repeat(np.arange(len(which)), m)
                rest = np.log(1 - gate) - log_sum_fast(c)
                by_attention = np.exp(c.ravel()[of * LATERS + spell.later[at]] + rest[of])
                p = gate[of] * spell.by_step[at] + by_attention * spell.by_cluster[at]
                total[which] += np.add.reduceat(np.log(p), ends_ - m)
            log_spell[index] = total
        return frequent[row], word, log_first, log_spell, firsts


def fit(docs: DataFrame, ranks: str, counts_out: list | None = None) -> Model:
    """Gather counts and all words of all training texts of docs and train the model."""
    size = subwords(ranks) + 2
    leads = np.append(np.insert(library(ranks)[1], 0, False), False)
    coded = durable(coded_texts(docs, ranks))
    counts = durable(word_counts(coded))
    total, vocabulary, texts = counts.agg(
        F.coalesce(F.sum("c"), F.lit(0)), F.count(F.lit(1)), F.coalesce(F.sum(F.when(F.col("word") == F.lit(bytearray(END)), F.col("c"))), F.lit(0))
    ).first()
    n_windows = coded.agg(F.coalesce(F.sum("windows"), F.lit(0))).first()[0]
    known = language(ranks, size, leads, fitted_classes(coded, size, n_windows), durable(steps_of(counts, ranks)), texts)
    weights = trained(known, coded, n_windows)
    frequent = counts.where(F.col("c") * WORD_SHARE >= total).toArrow()
    if counts_out is not None:
        counts_out.append(counts)
    words = frequent.column("word").to_pylist()
    return Model(known, weights, {w: i for i, w in enumerate(words)}, frequent.column("c").to_numpy(), int(total), int(vocabulary))


def own_counts(word: np.ndarray, sizes: np.ndarray, n_words: int) -> np.ndarray:
    """How often each token's word occurs in its text."""
    key = np.repeat(np.arange(len(sizes)), sizes) * (n_words + 1) + word
    order = np.argsort(key)
    new = np.append(True, key[order[1:]] != key[order[:-1]])
    run = np.cumsum(new) - 1
    out = np.empty(len(key), np.int32)
    out[order] = np.bincount(run)[run]
    return out


def score_documents(docs: DataFrame, ranks: str) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, novel_share: one row per row of docs.

    The model and the base learn from rows whose crc32 of doc_id as text is not 0 modulo 10 (a null doc_id: "None").
    A null or empty text is its end alone. Without training rows each token has the probability of an unknown one.
    novel_share is the share of tokens that occur in no training text but, if it is one, the row's own.
    Frequent words' counts are known to the workers; each other word of a text travels once to the corpus counts.
    """
    found: list[DataFrame] = []
    model = fit(docs, ranks, found)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        hold_memory()
        model = shared.value
        known = model.known
        log_known = np.log(known.known_share / np.maximum(1, known.first_mass))
        log_new = np.log(1 - known.known_share)
        counts = np.append(model.counts, 0)
        log_c = np.append(np.log10(model.counts + ALPHA), 0.0)
        with np.errstate(divide="ignore"):
            log_n = np.append(np.log(model.counts), -np.inf)
        for batch in text_slices(batches, 1 << 22):
            keys, ids = batch.column("row").to_numpy(), batch.column("doc_id")
            codes, sizes, words = words_of_column(batch.column("text"))
            row, word, log_first, log_spell, cluster = model.score(codes, sizes, words)
            sizes = sizes + 1
            starts = np.cumsum(sizes) - sizes
            held = np.array([held_out(i) for i in ids.to_pylist()], bool)
            # Of a word's count, what its own text has put there.
            own = np.where(np.repeat(held, sizes), 0, own_counts(word, sizes, len(words)))
            log_spell = log_spell + log_new[cluster]
            sure = row >= 0
            sums = lambda x: np.add.reduceat(np.where(sure, x, 0), starts)
            mixed = np.logaddexp(log_spell, log_known[cluster] + log_n[row])
            rare = np.flatnonzero(~sure)
            # A text's own row has a word that no text has, of its own key, so that these rows spread evenly.
            listed = [*words, END]
            lone = [listed[i] for i in word[rare].tolist()] + [b"\n%d" % k for k in keys.tolist()]
            tail = [
                ids.cast(pa.int64()), pa.array(held), pa.array(sizes, pa.int64()), pa.array(sums(1).astype(np.int64)),
                pa.array(sums(counts[row] <= own).astype(np.int64)), pa.array(sums(log_c[row]).astype(np.float64)),
                pa.array((np.add.reduceat(log_first.astype(np.float64), starts) + sums(mixed))),
                *[pa.nulls(len(keys), t) for t in (pa.float32(), pa.float32(), pa.int32())],
            ]
            head = [pa.nulls(len(rare), x.type) for x in tail[:7]]
            head += [pa.array(x[rare].astype(t)) for x, t in ((log_spell, np.float32), (log_known[cluster], np.float32), (own, np.int32))]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(lone, pa.binary()),
                    pa.array(np.concatenate((np.repeat(keys, sizes)[rare], keys))),
                    *(pa.concat_arrays([a, b]) for a, b in zip(head, tail, strict=True)),
                ],
                ["word", "row", "doc_id", "held", "n", "sure", "novel", "part", "sum", "spelled", "weight", "own"],
            )
        give_back()

    rows = docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", "text").mapInArrow(
        run,
        "word binary, row long, doc_id long, held boolean, n long, sure long, novel long, part double, sum double, "
        "spelled float, weight float, own int",
    )
    joined = rows.join(found[0], "word", "left")
    rare = F.col("n").isNull()
    here = lambda x: F.coalesce(F.sum(F.when(rare, x)), F.lit(0.0))
    chance = F.exp(F.col("spelled").cast("double")) + F.coalesce("c", F.lit(0)) * F.exp(F.col("weight").cast("double"))
    # Far below what a double holds, the counts add nothing or all there is.
    log_chance = F.when(chance > 0, F.log(chance)).otherwise(F.col("spelled").cast("double"))
    out = joined.groupBy("row").agg(
        F.max("doc_id").alias("doc_id"),
        F.max("held").alias("held_out"),
        F.max("n").alias("n_tokens"),
        (F.max("sure") + F.count(F.when(rare, F.col("c")))).alias("n_known"),
        (F.max("novel") + F.count(F.when(rare & (F.coalesce("c", F.lit(0)) <= F.col("own")), 1))).alias("novel"),
        (F.max("part") + here(F.log10(F.coalesce("c", F.lit(0)) + ALPHA))).alias("part"),
        ((F.max("sum") + here(log_chance)) / math.log(10)).alias("score"),
    )
    return out.select(
        "doc_id",
        "held_out",
        "n_tokens",
        "n_known",
        F.lit(model.total).cast("long").alias("train_tokens"),
        (F.col("part") - F.col("n_tokens") * F.lit(model.norm)).alias("base_score"),
        "score",
        (F.col("novel") / F.col("n_tokens")).alias("novel_share"),
    )
