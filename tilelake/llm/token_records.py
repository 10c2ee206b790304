"""Token ids in length-delimited binary records with masked checksums, and a separate offset index.

A record is: length of the payload (unsigned 64-bit), masked crc32 of those 8 bytes, payload, masked crc32 of the
payload. The payload is doc_id (signed 64-bit), number of ids (unsigned 32-bit), crc32 of the raw ids, and the ids as
16-bit or 32-bit integers packed with zstd. The index beside each shard has the offset of each record, so that a
reader may take records in any order. All integers are little-endian.

Shards are written by the tasks that hold them, under names of their own attempt; only shards that the finished job
reports are read, so a lost executor or a second attempt leaves no record twice.
"""

from __future__ import annotations

import bisect
import os
import re
import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilelake.llm.byte_bpe import PieceCoder
from tilelake.llm.common import durable, give_back, passing, shared_folder, text_slices

#: Fixed: the constant added to a rotated checksum, so that checksums stored beside data do not look like data's own.
MASK_DELTA = 0xA282EAD8

END_ID = 0
#: Added to the byte that tells the width of ids where a document has no doc_id.
NULL_ID = 128
RECORDS = "shard int, path string, n_docs long, n_tokens long"


def masked(data: bytes) -> int:
    crc = zlib.crc32(data)
    return ((crc >> 15 | crc << 17 & 0xFFFFFFFF) + MASK_DELTA) & 0xFFFFFFFF


def frame(payload: bytes) -> bytes:
    length = struct.pack("<Q", len(payload))
    return b"".join((length, struct.pack("<I", masked(length)), payload, struct.pack("<I", masked(payload))))


def unframe(data, at: int) -> tuple[bytes, int]:
    """The payload that starts at offset `at`, and the offset of the next record; ValueError if damaged."""
    head = bytes(data[at : at + 12])
    if len(head) < 12 or masked(head[:8]) != struct.unpack("<I", head[8:])[0]:
        raise ValueError(f"damaged record length at {at}")
    end = at + 12 + struct.unpack("<Q", head[:8])[0]
    payload = bytes(data[at + 12 : end])
    if len(data) < end + 4 or masked(payload) != struct.unpack("<I", bytes(data[end : end + 4]))[0]:
        raise ValueError(f"damaged record at {at}")
    return payload, end + 4


def pack(doc_id: int | None, ids: bytes, press=zstandard.ZstdCompressor(level=1)) -> bytes:  # noqa: B008
    """ids: little-endian unsigned 32-bit integers."""
    wide = np.frombuffer(ids, "<u4")
    narrow = wide.astype("<u2") if not len(wide) or wide.max() < 1 << 16 else wide
    head = struct.pack("<qIIB", doc_id or 0, len(wide), zlib.crc32(ids), narrow.itemsize + (NULL_ID if doc_id is None else 0))
    return head + press.compress(narrow.tobytes())


def unpack(payload: bytes, open_=zstandard.ZstdDecompressor()) -> tuple[int | None, bytes]:  # noqa: B008
    doc_id, n, crc, size = struct.unpack_from("<qIIB", payload)
    doc_id, size = None if size >= NULL_ID else doc_id, size % NULL_ID
    ids = np.frombuffer(open_.decompress(payload[17:]), f"<u{size}").astype("<u4").tobytes()
    if len(ids) != 4 * n or zlib.crc32(ids) != crc:
        raise ValueError(f"ids of {doc_id} do not match their checksum")
    return doc_id, ids


_LIBRARY: dict[str, tuple] = {}


def library_coder(path: str):
    """(encode, its PieceCoder): encodes as tokenizers' encode(text, add_special_tokens=False) would, distinct pre-tokens once.

    Texts that hold the text of an added token go to the library whole, which may give them the added token's id.
    """
    if path not in _LIBRARY:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tilelake import _tokenizer_assets
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        added = [x.content for x in tokenizer.get_added_tokens_decoder().values()]

        def whole(text):
            return np.array(tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4").tobytes()

        (feed,) = np.frombuffer(whole("\n"), "<u4").tolist()

        class Pieces(PieceCoder):
            """Pieces go to the library many at a time, one to a line; a line feed is a pre-token of its own there."""

            encode_whole = staticmethod(whole)

            def pieces(self, pieces, lead):
                out = []
                for at in range(0, len(pieces), 4096):
                    some = [lead + x for x in pieces[at : at + 4096]]
                    lines = ["\n".join(some[k : k + 64]) for k in range(0, len(some), 64)]
                    flat = []
                    for x in tokenizer.encode_batch_fast(lines, add_special_tokens=False):
                        flat += x.ids
                        flat.append(feed)
                    ids = np.array(flat, "<u4")
                    cuts = (4 * np.flatnonzero(ids == feed)).tolist()
                    if len(cuts) != len(some):
                        raise ValueError("this tokenizer joins line feeds with what stands beside them")
                    raw = ids.tobytes()
                    out += [raw[a:b] for a, b in zip([0, *(c + 4 for c in cuts[:-1])], cuts, strict=True)]
                return out

        pieces = Pieces(_tokenizer_assets.PATTERN, lambda words: [whole(x) for x in words], limit=700_000)
        marks = pc.MatchSubstringOptions("|".join(map(re.escape, added)))

        def encode(texts: pa.Array):
            """Ids of all texts in turn and where each text's begin; null counts as empty."""
            texts = pc.fill_null(texts, "")
            special = pc.call_function("match_substring_regex", [texts], marks).to_numpy(zero_copy_only=False) if added else np.zeros(len(texts), bool)
            ids, starts = pieces.encode_column(pc.if_else(pa.array(special), "", texts))
            if not special.any():
                return ids, starts
            parts = [np.frombuffer(whole(texts[i].as_py()), "<u4") if special[i] else ids[starts[i] : starts[i + 1]] for i in range(len(texts))]
            return np.concatenate(parts), np.append(0, np.cumsum([len(x) for x in parts]))

        _LIBRARY[path] = (encode, pieces)
    return _LIBRARY[path]


class Shards:
    """Which shard a row goes to: shards ascend with doc_id, rows without one come first.

    cuts are doc_ids that cut the rows into even ranges. A doc_id that several cuts name, or the rows without one where
    they are many, have several shards of their own, among which rows are dealt by their text.
    """

    def __init__(self, cuts: list[int], nulls: int):
        self.cuts = sorted({*cuts})
        self.nulls = max(1, nulls)
        self.first, at = [], self.nulls
        self.own = {c: cuts.count(c) for c in self.cuts}
        for c in self.cuts:
            self.first.append(at)
            at += 1 + (self.own[c] if self.own[c] > 1 else 0)
        self.first.append(at)
        self.count = at + 1

    def of(self, doc_id: int | None, text_crc: int) -> int:
        if doc_id is None:
            return text_crc % self.nulls
        at = bisect.bisect_left(self.cuts, doc_id)
        own = self.own.get(doc_id, 1)
        return self.first[at] + (1 + text_crc % own if own > 1 else 0)


def shards_of(docs: DataFrame, shards: int | None, rows_each: int = 50_000) -> Shards:
    """By default as many shards as shuffle partitions, or more where a shard would get more than rows_each rows."""
    n, nulls = docs.agg(F.count(F.lit(1)), F.count(F.when(F.col("doc_id").isNull(), 1))).first()
    shards = shards or max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-n // rows_each))
    cuts = [k / shards for k in range(1, shards)]
    got = docs.agg(F.percentile_approx("doc_id", cuts, 100 * shards)).first()[0] if cuts else None
    return Shards(list(got or []), shards * nulls // max(1, n))


def write_records(docs: DataFrame, path: str, folder: str, shards: int | None = None) -> DataFrame:
    """Encode (doc_id, text), write shards in ascending doc_id order under folder, and return their manifest.

    A null text counts as empty; each document ends with END_ID. Rows without a doc_id come first, repeated doc_ids in
    order of their shards and records. Ranges come from a scan of doc_id alone, so texts are encoded
    once; what moves through the shuffle is the packed records.
    """
    spark = docs.sparkSession
    plan = shards_of(docs, shards)
    job = f"{folder.rstrip('/')}/token-records-{uuid.uuid4().hex}"

    def encoded(batches):
        encode, _ = library_coder(path)
        for batch in text_slices(batches, 1 << 23):
            doc_ids = batch.column("doc_id").to_pylist()
            ids, starts = encode(batch.column("text"))
            end = END_ID.to_bytes(4, "little")
            raw = [ids[a:b].tobytes() + end for a, b in zip(starts.tolist(), starts[1:].tolist(), strict=False)]
            payloads = [pack(i, x) for i, x in zip(doc_ids, raw, strict=True)]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([plan.of(i, zlib.crc32(x)) for i, x in zip(doc_ids, payloads, strict=True)], pa.int32()),
                    pa.array(doc_ids, pa.int64()),
                    pa.array(np.diff(starts) + 1, pa.int64()),
                    pa.array(payloads, pa.binary()),
                ],
                ["shard", "doc_id", "n_tokens", "payload"],
            )
        give_back()

    def store(batches):
        target, base = fs.FileSystem.from_uri(job)
        target.create_dir(base)
        now, out, offsets, totals, done = None, None, [], [0, 0], []

        def close():
            nonlocal out
            if out is not None:
                out.close()
                with target.open_output_stream(f"{totals[2]}.index") as index:
                    index.write(np.array(offsets, "<u8").tobytes())
                done.append((now, totals[2].removeprefix(base), totals[0], totals[1]))
                out = None

        for batch in batches:
            for shard, n, payload in zip(*(batch.column(c).to_pylist() for c in ("shard", "n_tokens", "payload")), strict=True):
                if shard != now:
                    close()
                    now, offsets, at = shard, [], 0
                    totals = [0, 0, f"{base}/{shard:06d}-{uuid.uuid4().hex}.records"]
                    out = target.open_output_stream(totals[2])
                record = frame(payload)
                out.write(record)
                offsets.append(at)
                at += len(record)
                totals[0] += 1
                totals[1] += n
        close()
        if done:
            yield pa.RecordBatch.from_arrays(
                [pa.array(x, t) for x, t in zip(zip(*done, strict=True), (pa.int32(), pa.string(), pa.int64(), pa.int64()), strict=True)],
                ["shard", "path", "n_docs", "n_tokens"],
            )

    rows = docs.select("doc_id", "text").mapInArrow(encoded, "shard int, doc_id long, n_tokens long, payload binary")
    rows = rows.repartition(plan.count, "shard").sortWithinPartitions("shard", "doc_id", "payload")
    manifest = durable(rows.mapInArrow(store, RECORDS))
    return manifest.withColumn("path", F.concat(F.lit(job), "path"))


def read_records(manifest: DataFrame, keep_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 (and ids) of every record of the manifest's shards, found by their index.

    start counts the ids of all records before it in the order of the shards. The running sum goes over the
    manifest, which has a row for each shard and no more.
    """
    shards = [tuple(x) for x in manifest.select("shard", "path", "n_tokens").orderBy("shard").collect()]
    starts = np.cumsum([0] + [x[2] for x in shards])[:-1].tolist()
    spark = manifest.sparkSession
    names = ["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * keep_ids
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * keep_ids
    if not shards:
        return spark.createDataFrame([], schema)
    places = spark.createDataFrame(
        [(k, x[1], s) for k, (x, s) in enumerate(zip(shards, starts, strict=True))], "k int, path string, start long"
    )

    def load(batches):
        for batch in batches:
            for path, start in zip(batch.column("path").to_pylist(), batch.column("start").to_pylist(), strict=True):
                source, name = fs.FileSystem.from_uri(path)
                with source.open_input_stream(f"{name}.index") as file:
                    offsets = np.frombuffer(file.read(), "<u8").tolist()
                with source.open_input_file(name) as file:
                    ends = [*offsets[1:], file.size()]
                    for at in range(0, len(offsets), 500):
                        rows = []
                        for a, b in zip(offsets[at : at + 500], ends[at : at + 500], strict=True):
                            doc_id, ids = unpack(unframe(file.read_at(b - a, a), 0)[0])
                            rows.append((doc_id, start, len(ids) // 4, zlib.crc32(ids), *([np.frombuffer(ids, "<i4")] * keep_ids)))
                            start += len(ids) // 4
                        kinds = [pa.int64()] * 4 + [pa.list_(pa.int32())] * keep_ids
                        yield pa.RecordBatch.from_arrays(
                            [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names
                        )

    return places.repartition(len(shards), "k").mapInArrow(load, schema)


def token_records(docs: DataFrame, path: str, folder: str | None = None, shards: int | None = None) -> DataFrame:
    """Write docs as token records and read them back: doc_id, start, n_tokens, ids_crc32."""
    folder = folder or passing(docs.sparkSession, f"{shared_folder(docs.sparkSession)}/token-records-{uuid.uuid4().hex}")
    return read_records(write_records(docs, path, folder, shards))
