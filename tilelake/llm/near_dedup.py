"""Near-duplicates: similarity sketches by rounds of bin placement, banding, exact verification, components.

Sketch. A set of n shingles fills t bins. In each of the first t rounds every shingle is hashed to one bin; in the
next t rounds all shingles go to bin 0, then 1, and so on, which fills what is left. A value carries its round in its
high bits, so the first round that reaches a bin decides it, and the least hash within that round. Each bin of two sets
agrees with probability equal to their Jaccard similarity, in about O(n + t log t) steps.

Links. Texts of one word sequence are one node. A bucket is one band of one node. First every member of a bucket is
checked against the bucket's smallest member, and links are joined to components. What is still apart in a bucket is
then compared in full, but never written out as pairs: a bucket's members are dealt to blocks of a bounded size, and a
task compares one block with one other. The first pass compares sketches and keeps the members that have a likely
partner in another component; the second compares the full sets of those and returns links that join components. Two
nodes of a common bucket have then been compared unless they are connected already, so components lose no link. All
links are confirmed on the full sets of both texts.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilelake.llm.common import durable, free_name, give_back, join_apart, maybe_among, sorted_distinct, text_slices, without, word_hashes, words_of_column

_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit integers whose output bits all depend on all input bits."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


def shingles(words: list[bytes], size: int) -> np.ndarray:
    """The distinct shingles of a text as sorted 64-bit hashes; a text of fewer words is one shingle."""
    return shingle_sets(word_hashes(words), np.array([len(words)]), size)[0]


def shingle_sets(hashes: np.ndarray, sizes: np.ndarray, size: int) -> list[np.ndarray]:
    """`shingles` of each text, from the hashes of their words one after the other and their numbers of words."""
    out: list = [np.empty(0, np.uint64)] * len(sizes)
    starts = np.cumsum(sizes) - sizes
    rolled = roll(hashes, size) if len(hashes) >= size else None
    for i, (start, n) in enumerate(zip(starts.tolist(), sizes.tolist(), strict=True)):
        if n >= size:
            out[i] = sorted_distinct(rolled[start : start + n - size + 1])
        elif n:
            out[i] = roll(hashes[start : start + n], n)
    return out


def roll(hashes: np.ndarray, width: int) -> np.ndarray:
    """A 64-bit hash of each window of `width` words."""
    rolled = np.full(len(hashes) - width + 1, width, np.uint64)
    for k in range(width):
        rolled = mix(rolled + hashes[k : k + len(rolled)]) * _MULTIPLIER
    return rolled


def column_sets(texts, size: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Shingle sets of an Arrow column of texts, and the words' hashes with the number of words of each text."""
    codes, sizes, words = words_of_column(texts)
    hashes = word_hashes(words)[codes]
    return shingle_sets(hashes, sizes, size), hashes, sizes


def sketch(elements: np.ndarray, bins: int, seed: int = 1) -> np.ndarray:
    """`bins` values (round in the high 32 bits, hash in the low ones) of a non-empty set of 64-bit hashes."""
    full = np.uint64(0xFFFFFFFFFFFFFFFF)
    out = np.full(bins, full)
    step = max(1, 2 * bins // len(elements))
    for first in range(0, 2 * bins, step):
        rounds = np.arange(first, min(first + step, 2 * bins), dtype=np.uint64)
        salt = mix(rounds + np.uint64(seed << 20) + np.uint64(1))
        h = mix(elements[None, :] ^ salt[:, None])
        place = ((h >> np.uint64(32)) * np.uint64(bins) >> np.uint64(32)).astype(np.int64)
        late = rounds >= bins
        if late.any():
            place[late] = (rounds[late] - np.uint64(bins)).astype(np.int64)[:, None]
        value = rounds[:, None] << np.uint64(32) | h & np.uint64(0xFFFFFFFF)
        np.minimum.at(out, place.ravel(), value.ravel())
        if not (out == full).any():
            break
    return out


def signatures(docs: DataFrame, size: int, bins: int, bands: int) -> DataFrame:
    """doc_id, n_shingles, words_key (128-bit hash of the words' hashes in turn, null without words), bands
    (array<long>), and the low byte of each bin (binary)."""

    def run(batches):
        for batch in text_slices(batches):
            keys, rows, low = [], [], []
            sets, hashes, sizes = column_sets(batch.column("text"), size)
            ends = np.cumsum(sizes).tolist()
            for found, end, n in zip(sets, ends, sizes.tolist(), strict=True):
                if not n:
                    keys.append(None)
                    rows.append(None)
                    low.append(None)
                    continue
                keys.append(xxhash.xxh3_128_digest(hashes[end - n : end].tobytes()))
                filled = sketch(found, bins)
                low.append(filled.astype(np.uint8).tobytes())
                parts = filled.reshape(bands, -1)
                code = np.arange(1, bands + 1, dtype=np.uint64)
                for k in range(parts.shape[1]):
                    code = mix(code * _MULTIPLIER + parts[:, k])
                rows.append(code.view(np.int64))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id").cast(pa.int64()),
                    pa.array([len(x) for x in sets], pa.int64()),
                    pa.array(keys, pa.binary()),
                    pa.array(rows, pa.list_(pa.int64())),
                    pa.array(low, pa.binary()),
                ],
                ["doc_id", "n_shingles", "words_key", "bands", "low"],
            )
        give_back()

    return docs.select("doc_id", "text").mapInArrow(
        run, "doc_id long, n_shingles long, words_key binary, bands array<long>, low binary"
    )


def verified(docs: DataFrame, pairs: DataFrame, size: int, percent: int, part: int = 1000) -> DataFrame:
    """Of distinct pairs (a, b) of doc_ids, a durable table, those with 100 * intersection >= percent * union, on the
    full shingle sets.

    A task gets one text a and then its partners' texts. A text with very many partners is dealt to parts of about
    `part` of them, so that its partners spread; it travels once for each part.
    """
    counts = pairs.groupBy("a").agg(F.count(F.lit(1)).alias("n"))
    total = pairs.count()
    # Fewer than 1000 texts have a thousandth of all pairs; no other one needs to be cut.
    heavy = counts.where((F.col("n") * 1000 > total) & (F.col("n") > part))
    heavy = F.broadcast(heavy.select("a", F.ceil(F.col("n") / part).cast("int").alias("parts")))
    dealt = pairs.join(heavy, "a", "left").select(
        "a", "b", F.coalesce(F.expr("pmod(xxhash64(b), parts)").cast("int"), F.lit(0)).alias("part"), F.coalesce("parts", F.lit(1)).alias("parts")
    )
    ends = pairs.select(F.explode(F.array("a", "b")).alias("a")).distinct()
    texts = maybe_among(docs.select("doc_id", "text"), ends, "doc_id")
    texts = texts.select(F.col("doc_id").alias("node"), F.col("text"))
    firsts = texts.join(dealt.groupBy(F.col("a").alias("node")).agg(F.max("parts").alias("parts")), "node")
    firsts = firsts.select(F.col("node").alias("a"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(None).cast("long").alias("b"), "text")
    others = dealt.join(texts, dealt["b"] == texts["node"]).select("a", "part", "b", "text")
    both = firsts.unionByName(others).repartition("a", "part").sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())

    def run(batches):
        last, own = None, None
        for batch in text_slices(batches):
            sets, _, _ = column_sets(batch.column("text"), size)
            rows, keep = zip(*(batch.column(c).to_pylist() for c in ("a", "part", "b")), strict=True), []
            for (a, at, b), other in zip(rows, sets, strict=True):
                if b is None and last != (a, at):
                    last, own = (a, at), []
                if b is None:  # rows that repeat a doc_id may differ in text; any of them links
                    own.append(other)
                keep.append(b is not None and any(linked(x, other, percent) for x in own))
            mask = pa.array(keep)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], ["a", "b"])

    return both.mapInArrow(run, "a long, b long").distinct()


def linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    """Whether 100 * intersection >= percent * union holds of two sorted sets that are not both empty."""
    if 100 * min(len(x), len(y)) < percent * max(len(x), len(y)):
        return False
    both = np.concatenate((x, y))
    both.sort()
    common = int((both[1:] == both[:-1]).sum())
    return common > 0 and 100 * common >= percent * (len(both) - common)


def components(links: DataFrame) -> DataFrame:
    """(a, b) -> (id, root): the smallest id reachable, for each id that has a link.

    Labels go to neighbours as minima, then each label takes its own label's label. Minima combine before they move, and
    ids that hold a great share of the links or labels are joined apart (join_apart), so a node with very many links, or
    a component of very many nodes, is no burden. Ends when a round changes nothing.
    """
    both = links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    both = durable(both.where("a <> b").distinct())
    labels = both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m"))
    labels = durable(labels.select("id", F.least("id", "m").alias("root")))
    while True:
        near = join_apart(both, labels.select(F.col("id").alias("b"), "root"), ["b"]).groupBy("a").agg(F.min("root").alias("m"))
        step = labels.join(near.withColumnRenamed("a", "id"), "id").select(
            "id", F.least("root", "m").alias("next"), "root"
        )
        step = durable(step)
        jump = step.select(F.col("id").alias("next"), F.col("next").alias("far"))
        step = join_apart(step, jump, ["next"], "left").select(
            "id", F.least("next", "far").alias("root"), (F.least("next", "far") < F.col("root")).alias("moved")
        )
        step = durable(step)
        labels = step.select("id", "root")
        if not step.where("moved").limit(1).count():
            return labels


def blocked(members: DataFrame, compare, value: str, schema: str, block: int, most_bytes: int = 1 << 22) -> DataFrame:
    """Compare members (bucket, node, root, value) of each bucket, a block of about `block` members, or of as many as
    have about `most_bytes` bytes of values, with another at a time.

    compare(nodes, roots, values, first) gets the rows of a task as arrays and lists; first marks those of the first
    block, which are to be compared with the others, or is None where all are one block. It yields columns of `schema`.
    A member of a bucket of m is copied m / block times.
    """
    by_bytes = F.coalesce(F.sum(F.octet_length(value)), F.lit(0)) / most_bytes
    sizes = members.groupBy("bucket").agg(
        F.ceil(F.greatest(F.count(F.lit(1)) / block, by_bytes)).cast("int").alias("blocks"), F.min("root").alias("least_root"), F.max("root").alias("most_root")
    )
    dealt = members.join(sizes.where("least_root < most_root"), "bucket").select(
        "bucket", "node", "root", value, "blocks", F.expr("cast(pmod(xxhash64(node, 7), blocks) as int)").alias("own")
    )
    tasks = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(
        "bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "node", "root", value,
        (F.col("own") > F.col("other")).alias("second"),
    )
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches):
        def solve(t):
            second = t.column("second").to_numpy(zero_copy_only=False)
            same = t.column("i")[0] == t.column("j")[0]
            first = None if same else ~second
            return compare(
                t.column("bucket")[0].as_py(), t.column("node").to_numpy(), t.column("root").to_numpy(), t.column(value), first
            )

        rest = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            rest = pa.concat_tables([rest, table]).combine_chunks() if rest is not None and len(rest) else table
            key = np.stack([rest.column(c).to_numpy() for c in ("bucket", "i", "j")])
            cuts = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1
            out = [solve(rest.slice(a, b - a)) for a, b in zip([0, *cuts[:-1]], cuts, strict=False)]
            rest = rest.slice(int(cuts[-1]) if len(cuts) else 0)
            yield joined(out)
        if rest is not None and len(rest):
            yield joined([solve(rest)])

    def joined(parts):
        columns = [np.concatenate([p[k] for p in parts]) if parts else np.empty(0, np.int64) for k in range(len(names))]
        return pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in columns], names)

    order = ["bucket", "i", "j"]
    return tasks.repartition(*order).sortWithinPartitions(*order).mapInArrow(run, schema)


def _likely(least: float):
    """Members that have a partner of another component whose sketch agrees with theirs in a share `least` of bins."""

    def compare(bucket, nodes, roots, values, first):
        bins = np.frombuffer(b"".join(values.to_pylist()), np.uint8).reshape(len(nodes), -1)
        left = np.arange(len(nodes)) if first is None else np.flatnonzero(first)
        right = left if first is None else np.flatnonzero(~first)
        near = np.zeros(len(nodes), bool)
        for at in range(0, len(left), 64):
            some = left[at : at + 64]
            agree = (bins[some, None] == bins[None, right]).mean(axis=2)
            hit = (agree >= least) & (roots[some, None] != roots[None, right])
            near[some] |= hit.any(axis=1)
            near[right] |= hit.any(axis=0)
        return np.full(near.sum(), bucket), nodes[near]

    return compare


def _linking(size: int, percent: int):
    """Links between members of different components, on their full texts; as many as join the task's components."""

    def compare(bucket, nodes, roots, values, first):
        sets = column_sets(values, size)[0]
        lengths = np.array([len(x) for x in sets])
        parent = {r: r for r in roots.tolist()}

        def find(r):
            while parent[r] != r:
                parent[r] = r = parent[parent[r]]
            return r

        left = range(len(nodes)) if first is None else np.flatnonzero(first).tolist()
        a, b = [], []
        for x in left:
            right = np.arange(x + 1, len(nodes)) if first is None else np.flatnonzero(~first)
            fits = 100 * np.minimum(lengths[right], lengths[x]) >= percent * np.maximum(lengths[right], lengths[x])
            for y in right[fits].tolist():
                p, q = find(roots[x]), find(roots[y])
                if p == q:
                    continue
                if linked(sets[x], sets[y], percent):
                    parent[p] = q
                    a.append(min(nodes[x], nodes[y]))
                    b.append(max(nodes[x], nodes[y]))
        return np.array(a, np.int64), np.array(b, np.int64)

    return compare


def near_duplicates(
    docs: DataFrame, size: int = 5, percent: int = 85, bins: int = 192, bands: int = 32, block: int = 256
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of docs.

    Words are what stands between ASCII white space after lower-casing A-Z. Texts without words (null, empty) have no
    shingles and are linked with nothing. component_id is the smallest doc_id reachable over links. Rows that share a
    doc_id are one node. A row without a doc_id has no node: its component_id is that of its copies, or null, and it
    is kept only in the latter case. With 32 bands of 6, a pair of similarity 0.85 shares no band once in 4e6 times,
    and its sketches agree in fewer bins than are asked for (5 standard deviations below) once in 3e6 times.
    """
    marks = durable(signatures(docs, size, bins, bands))
    # Copies of one text: groupBy combines them before they move. first() is any of equal values.
    copies = marks.where("words_key is not null").groupBy("words_key").agg(
        F.min("doc_id").alias("node"), F.first("bands").alias("bands"), F.first("low").alias("low")
    )
    copies = durable(copies)
    nodes = copies.where("node is not null")
    entries = nodes.select("node", F.explode("bands").alias("bucket"))
    buckets = entries.groupBy("bucket").agg(F.min("node").alias("lead"), F.max("node").alias("top")).where("lead < top")
    shared = durable(entries.join(buckets.select("bucket", "lead"), "bucket"))
    stars = durable(shared.where("node <> lead").select(F.col("lead").alias("a"), F.col("node").alias("b")).distinct())
    links = durable(verified(docs, stars, size, percent))
    roots = components(links)

    others = shared.where("node <> lead").select("bucket", "node").join(roots.withColumnRenamed("id", "node"), "node", "left")
    others = others.withColumn("root", F.coalesce("root", "node"))
    open_ = others.groupBy("bucket").agg(F.min("root").alias("m"), F.max("root").alias("n")).where("m < n").select("bucket")
    others = durable(others.join(open_, "bucket", "left_semi"))
    share = percent / 100
    least = share - 5 * (share * (1 - share) / bins) ** 0.5
    apart = others.join(nodes.select("node", "low"), "node")
    likely = blocked(apart, _likely(least), "low", "bucket long, node long", block).distinct()
    likely = durable(likely.join(others, ["bucket", "node"]))
    texts = maybe_among(docs.select("doc_id", "text"), likely.select("node").distinct(), "doc_id")
    texts = texts.select(F.col("doc_id").alias("node"), "text")
    more = blocked(likely.join(texts, "node"), _linking(size, percent), "text", "a long, b long", block)
    more = durable(more.distinct())
    if more.limit(1).count():
        roots = components(links.union(more))

    named = marks.select("doc_id", "n_shingles", "words_key").join(copies.select("words_key", "node"), "words_key", "left")
    named = named.join(roots.select(F.col("id").alias("node"), "root"), "node", "left")
    component = F.coalesce("root", "node", "doc_id")
    return named.select(
        "doc_id",
        "n_shingles",
        component.alias("component_id"),
        F.col("doc_id").eqNullSafe(component).alias("kept"),
    )


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs whose doc_id leads its component, with all their columns, whatever those are called; one of
    each repeated doc_id's copies.

    Rows of docs without words stay.
    """
    name = free_name(docs, "_lost")
    lost = near_duplicates(docs, **options).where("not kept").select(F.col("doc_id").alias(name)).distinct()
    return without(docs, durable(lost), name, lambda d, x: d["doc_id"].eqNullSafe(x[name]))


ORACLE = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ',
    'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN []
    WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) END AS s FROM words),
items AS (SELECT doc_id, len(s) AS n, unnest(s) AS shingle FROM sets),
pairs AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS i, any_value(a.n) AS na, any_value(b.n) AS nb
  FROM items a JOIN items b ON a.shingle = b.shingle AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM pairs WHERE 100 * i >= 85 * (na + nb - i)),
edges AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT doc_id AS id, doc_id AS root FROM documents
  UNION SELECT e.b, r.root FROM reach r JOIN edges e ON r.id = e.a)
SELECT s.doc_id, len(s.s) AS n_shingles, c.root AS component_id, s.doc_id = c.root AS kept
FROM sets s JOIN (SELECT id, min(root) AS root FROM reach GROUP BY id) c ON s.doc_id = c.id
"""
