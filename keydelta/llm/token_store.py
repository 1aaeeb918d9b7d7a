"""Token ids in binary files, coded by a static range asymmetric numeral system.

One frequency table, counted over all documents and shared by every block, maps
each id to a slice of 2**SCALE slots. A block holds the ids of whole documents
and is coded on its own by interleaved lanes (lane = position modulo the lane
count), all moved together by numpy. Every ``SEGMENT`` steps the decoder's lane
states and its place in the word stream are kept as a checkpoint, so the
segments of one block can be decoded in parallel; a CRC of each segment's ids
and one of the whole payload guard against damage.

A file is a magic string, the frequency table with its checksum, then blocks, so
a file can be read with nothing else at hand. Each block's header lists its
documents and their lengths, so a block can be read alone from its place. Files
are written in ascending doc_id order under a name of the attempt that wrote
them; the manifest, a Spark table committed by Spark, names the files that count,
so a retried or speculative task leaves no double rows.

Null text is the empty text (its ids: the end id only). Repeated rows are
separate documents, in the order of (doc_id, crc32 of the ids, ids), so that rows
of one id are dealt to several tasks too. Null doc_id sorts first. An empty table
writes no file and reads back as no rows; other columns are ignored.
"""

from __future__ import annotations

import os
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from keydelta.llm.common import shared_dir, spill
from keydelta.llm.textvec import tidy

SCALE = 20  # bits of a frequency
LOW = np.uint64(1 << 31)  # lane states stay in [2**31, 2**63)
MAX_LANES = 2048
SEGMENT = 64  # steps between checkpoints
BLOCK_IDS = 1 << 19  # a block closes after the document that reaches this many ids
MAGIC = b"KDRANS02"
TOP = struct.Struct("<8sIII")  # magic, symbols, bytes of the packed table, its crc
HEADER = struct.Struct("<IIIIII")  # documents, ids, lanes, words, segments, payload crc


# --- the shared table ---------------------------------------------------------------------------------------


def quantise(counts: np.ndarray) -> np.ndarray:
    """Frequencies of sum 2**SCALE, each at least 1, near the counts' shares."""
    total, n = 1 << SCALE, len(counts)
    if n > total:
        raise ValueError(f"more than {total} symbols")
    spare = total - n
    weight = counts.astype(np.float64)
    share = weight / weight.sum() * spare if weight.sum() else np.full(n, spare / n)
    freq = np.floor(share).astype(np.int64)
    order = np.lexsort((np.arange(n), -(share - freq)))
    freq[order[: spare - int(freq.sum())]] += 1
    return (freq + 1).astype(np.uint64)


class Table:
    """Frequencies, their running sums, and the symbol of every slot."""

    def __init__(self, freq: np.ndarray):
        self.freq = freq.astype(np.uint64)
        self.cum = np.concatenate([np.zeros(1, np.uint64), np.cumsum(self.freq)[:-1]]).astype(np.uint64)
        self.symbol = np.repeat(np.arange(len(freq), dtype=np.uint32), self.freq.astype(np.int64))


def pack_top(freq: np.ndarray) -> bytes:
    """A file's beginning: the frequency table that all its blocks are coded by."""
    body = zlib.compress(freq.astype("<u4").tobytes(), 6)
    return TOP.pack(MAGIC, len(freq), len(body), zlib.crc32(body)) + body


def top_of(file) -> bytes:
    """The fixed part of an open file's beginning, which has the checksum of the table."""
    return file.read_at(TOP.size, 0)


def unpack_top(file) -> Table:
    """The table of an open file."""
    magic, symbols, size, crc = TOP.unpack(top_of(file))
    body = file.read_at(size, TOP.size)
    if magic != MAGIC or zlib.crc32(body) != crc:
        raise ValueError("not a token file, or its table is damaged")
    return Table(np.frombuffer(zlib.decompress(body), "<u4", symbols).astype(np.uint64))


# --- one block ----------------------------------------------------------------------------------------------


def _lanes(n: int) -> int:
    lanes = 1
    while lanes < MAX_LANES and lanes * SEGMENT * 4 < n:
        lanes *= 2
    return lanes


def encode_ids(ids: np.ndarray, table: Table) -> tuple[int, list[tuple[int, bytes, int]], bytes]:
    """(lanes, checkpoints as (first word, lane states, crc of the segment's ids), word stream)."""
    n = len(ids)
    lanes = _lanes(n)
    steps = -(-n // lanes)
    freq, cum = table.freq[ids], table.cum[ids]
    scale, shift = np.uint64(SCALE), np.uint64(32)
    limit = np.uint64((int(LOW) >> SCALE) << 32)
    state = np.full(lanes, LOW, np.uint64)
    words: list[np.ndarray] = []
    starts: list[tuple[int, np.ndarray]] = []  # words still to come before the step, states on entering it
    emitted = 0
    for t in range(steps - 1, -1, -1):
        a, b = t * lanes, min(n, (t + 1) * lanes)
        k = b - a
        f, s = freq[a:b], state[:k]
        over = s >= limit * f
        if over.any():
            words.append((s[over] & np.uint64(0xFFFFFFFF)).astype("<u4"))
            emitted += len(words[-1])
            s = np.where(over, s >> shift, s)
        q = s // f
        state[:k] = (q << scale) + (s - q * f) + cum[a:b]
        if t % SEGMENT == 0:
            starts.append((emitted, state.copy()))
    stream = np.concatenate(words[::-1]) if words else np.zeros(0, "<u4")
    marks = []
    for i, (left, states) in enumerate(reversed(starts)):
        a = i * SEGMENT * lanes
        crc = zlib.crc32(ids[a : a + SEGMENT * lanes].astype("<u4").tobytes())
        marks.append((emitted - left, states.astype("<u8").tobytes(), crc))
    return lanes, marks, stream.tobytes()


def decode_segment(table: Table, lanes: int, n: int, k: int, mark: tuple[int, bytes, int], stream: np.ndarray) -> np.ndarray:
    """Ids of segment k of a block of n ids; independent of all other segments."""
    first = k * SEGMENT * lanes
    last = min(n, first + SEGMENT * lanes)
    out = np.empty(last - first, np.uint32)
    state = np.frombuffer(mark[1], "<u8").astype(np.uint64)
    at, mask, scale, shift = mark[0], np.uint64((1 << SCALE) - 1), np.uint64(SCALE), np.uint64(32)
    for a in range(first, last, lanes):
        m = min(lanes, last - a)
        s = state[:m]
        slot = s & mask
        sym = table.symbol[slot]
        out[a - first : a - first + m] = sym
        s = table.freq[sym] * (s >> scale) + slot - table.cum[sym]
        under = np.flatnonzero(s < LOW)
        if len(under):
            s[under] = (s[under] << shift) | stream[at : at + len(under)]
            at += len(under)
        state[:m] = s
    if zlib.crc32(out.astype("<u4").tobytes()) != mark[2]:
        raise ValueError(f"segment {k}: checksum differs")
    return out


def pack_block(doc_ids: list[int | None], lengths: list[int], ids: np.ndarray, table: Table) -> bytes:
    lanes, marks, stream = encode_ids(ids, table)
    known = np.array([d is not None for d in doc_ids], np.uint8)
    body = b"".join([
        known.tobytes(), np.array([d or 0 for d in doc_ids], "<i8").tobytes(), np.array(lengths, "<u4").tobytes(),
        *[struct.pack("<II", w, crc) + states for w, states, crc in marks], stream,
    ])
    return HEADER.pack(len(doc_ids), len(ids), lanes, len(stream) // 4, len(marks), zlib.crc32(body)) + body


def unpack_block(block: bytes, table: Table) -> tuple[list[int | None], np.ndarray, np.ndarray]:
    """(doc ids, lengths, ids) of a block, every checksum tested."""
    docs, n, lanes, words, segments, crc = HEADER.unpack_from(block)
    body = memoryview(block)[HEADER.size :]
    if zlib.crc32(body) != crc:
        raise ValueError("block checksum differs")
    known = np.frombuffer(body, np.uint8, docs)
    names = np.frombuffer(body, "<i8", docs, docs)
    lengths = np.frombuffer(body, "<u4", docs, 9 * docs)
    at, marks, size = 13 * docs, [], 8 + 8 * lanes
    for k in range(segments):
        w, seg = struct.unpack_from("<II", body, at + k * size)
        marks.append((w, bytes(body[at + k * size + 8 : at + (k + 1) * size]), seg))
    stream = np.frombuffer(body, "<u4", words, at + segments * size).astype(np.uint64)
    parts = [decode_segment(table, lanes, n, k, m, stream) for k, m in enumerate(marks)]
    ids = np.concatenate(parts) if parts else np.zeros(0, np.uint32)
    return [int(d) if k else None for d, k in zip(names, known, strict=True)], lengths, ids


# --- tokenising ---------------------------------------------------------------------------------------------


class _Cache:
    """A dictionary of two generations: what is used survives, what is not goes."""

    def __init__(self, size: int):
        self.size, self.young, self.old = size, {"": b""}, {}

    def get(self, key: str) -> bytes | None:
        found = self.young.get(key)
        if found is None and (found := self.old.get(key)) is not None:
            self.young[key] = found
        return found

    def age(self) -> None:
        if len(self.young) > self.size:
            self.old, self.young = self.young, {"": b""}


#: A letter, and an ASCII mark or digit behind it.
_BEHIND = r"([a-zà-öø-ÿ])([!-/0-9:-@\[-`{-~])"

#: Lower-case letters that normalizers of text leave as they are.
_WORD = re.compile("[a-zß-öø-ÿ]+").fullmatch


def _lower(texts: pa.Array) -> pa.Array:
    """Lower case for the letters from U+00C0 to U+00DE; no nulls."""
    offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1]
    if not len(texts) or offsets[0] == offsets[-1]:
        return texts
    raw = np.frombuffer(texts.buffers()[2], np.uint8)[offsets[0] : offsets[-1]].copy()
    at = np.flatnonzero(raw[:-1] == 0xC3) + 1
    second = raw[at]
    raw[at[(second <= 0x9E) & (second != 0x97)]] += 0x20
    return pa.StringArray.from_buffers(len(texts), pa.py_buffer((offsets - offsets[0]).astype(np.int32)), pa.py_buffer(raw))


class ChunkEncoder:
    """The library's encoder over white-space-delimited chunks, each chunk once per cache.

    Only for tokenizers whose normalizer and pre-tokenizer never look across
    space, tab or line feed and drop them, that lower-case, and that part letters
    from an ASCII mark or digit behind them, as word_bpe_49k's; then ids of a text
    are those of its chunks, joined, and "The," has the ids of "the" and ",".
    ``tests/llm`` compares with whole texts.
    """

    SPLIT = "<|startoftext|>"  # a special token between chunks lets one call encode many

    def __init__(self, path: str, end_id: int, cache: int = 400_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # the task's core is what it has
        from tokenizers import Tokenizer, pre_tokenizers

        self.lib = Tokenizer.from_file(path)
        self.merged = self.lib.model.tokenize
        alphabet = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self.as_bytes = {c: alphabet.pre_tokenize_str(chr(c))[0][0] for c in range(0xDF, 0x100) if _WORD(chr(c))}
        self.split_id = self.lib.token_to_id(self.SPLIT)
        self.cache = _Cache(cache)
        self.end = np.array([end_id], "<u2").tobytes()

    def _library(self, stems: list[str]) -> None:
        known = self.cache.young
        words = [s for s in stems if _WORD(s)]
        if words:  # one word each by the normalizer and the pre-tokenizer: the library's model alone
            found = [[t.id for t in self.merged(s if s.isascii() else s.translate(self.as_bytes))] for s in words]
            ends = np.cumsum([2 * len(x) for x in found]).tolist()
            flat = np.array([i for x in found for i in x], "<u2").tobytes()
            known.update((s, flat[a:b]) for s, a, b in zip(words, [0, *ends], ends, strict=False))
            stems = [s for s in stems if not _WORD(s)]
        odd = [s for s in stems if "<|" in s]
        for s, e in zip(odd, self.lib.encode_batch_fast(odd, add_special_tokens=False), strict=True):
            known[s] = np.array(e.ids, "<u2").tobytes()
        plain = [s for s in stems if "<|" not in s] if odd else stems
        for i in range(0, len(plain), 500):
            part = plain[i : i + 500]
            ids = np.array(self.lib.encode_batch_fast([self.SPLIT.join(part)], add_special_tokens=False)[0].ids, "<u2")
            ends = [2 * int(x) for x in np.flatnonzero(ids == self.split_id)]
            if len(ends) != len(part) - 1:
                raise ValueError("the separator did not part the chunks")
            flat = ids.tobytes()
            known.update((s, flat[a:b]) for s, a, b in zip(part, [0, *[x + 2 for x in ends]], [*ends, len(flat)], strict=True))

    def arrow(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, each with the end id behind; where each text ends)."""
        flat = pc.fill_null(texts, "")
        # fewer distinct chunks: lower case, marks and digits behind letters apart; not where a special token may stand
        plain = pc.replace_substring_regex(_lower(pc.ascii_lower(flat)), _BEHIND, r"\1 \2")
        flat = pc.if_else(pc.match_substring(flat, "<|"), flat, plain)
        for gap in "\n\t":
            flat = pc.replace_substring(flat, gap, " ")
        cut = pc.split_pattern(flat, " ")
        coded = cut.flatten().dictionary_encode()
        chunks = coded.dictionary.to_pylist()
        ids = self._ids_of(chunks)
        ids.append(self.end)
        sizes = np.fromiter(map(len, ids), np.int64, len(ids)) // 2
        begins = np.cumsum(sizes) - sizes
        text_ends = np.asarray(cut.offsets)[1:] - np.asarray(cut.offsets)[0]
        order = np.insert(np.asarray(coded.indices), text_ends, len(chunks))
        n = sizes[order]
        stops = np.cumsum(n)
        at = np.arange(int(stops[-1]) if len(stops) else 0) + np.repeat(begins[order] - (stops - n), n)
        return np.frombuffer(b"".join(ids), "<u2")[at], stops[text_ends + np.arange(len(text_ends))]

    def _ids_of(self, chunks: list[str]) -> list[bytes]:
        self.cache.age()
        get, known = self.cache.get, self.cache.young
        out = [get(c) for c in chunks]
        new = [i for i, x in enumerate(out) if x is None]
        self._library([chunks[i] for i in new])
        for i in new:
            out[i] = known[chunks[i]]
        return out

    def texts(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text as little-endian uint16, with the end id."""
        ids, ends = self.arrow(pa.array(texts, pa.string()))
        return [ids[a:b].tobytes() for a, b in zip([0, *ends[:-1].tolist()], ends.tolist(), strict=True)]


@lru_cache(2)
def chunk_encoder(path: str, end_id: int) -> ChunkEncoder:
    """One per worker process, so that its cache outlives a task."""
    return ChunkEncoder(path, end_id)


def tokenise(docs: DataFrame, tokenizer: str, end_id: int, text: str = "text", key: str = "doc_id") -> DataFrame:
    """doc_id, ids (binary, uint16), n_tokens of every row, without an exchange."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = chunk_encoder(tokenizer, end_id)
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                ids, ends = enc.arrow(part.column(1))
                offsets = np.concatenate([[0], ends * 2]).astype(np.int32)
                packed = pa.BinaryArray.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(offsets), pa.py_buffer(ids.tobytes())])
                yield pa.RecordBatch.from_arrays([part.column(0), packed, pa.array(np.diff(offsets) // 2, pa.int64())], names=["doc_id", "ids", "n_tokens"])

    return docs.select(F.col(key).cast("long").alias("doc_id"), text).mapInArrow(tidy(run), "doc_id long, ids binary, n_tokens long")


# --- writing and reading ------------------------------------------------------------------------------------


def count_ids(tokens: DataFrame, vocabulary: int) -> np.ndarray:
    """How often each id occurs in all documents: one row per id and task, summed by id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(vocabulary, np.int64)
        for batch in batches:
            for x in batch.column(0):
                counts += np.bincount(np.frombuffer(x.as_py(), "<u2"), minlength=vocabulary)
        seen = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int64()), pa.array(counts[seen], pa.int64())], names=["id", "n"])

    found = tokens.select("ids").mapInArrow(tidy(run), "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()
    out = np.zeros(vocabulary, np.int64)  # at most one row per id of the vocabulary came to the driver
    for r in found:
        out[r["id"]] = r["n"]
    return out


def write(tokens: DataFrame, freq: np.ndarray, uri: str) -> DataFrame:
    """Write the ids in ascending doc_id order as files below uri; returns the manifest.

    Manifest: file, offset, length, first_doc, block, documents, tokens and start, the ids of all blocks before.
    """
    spark = tokens.sparkSession
    shared = spark.sparkContext.broadcast(freq)  # bounded by the vocabulary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = pafs.FileSystem.from_uri(uri)
        table, top = Table(shared.value), pack_top(shared.value)
        rows, out, name, at = [], None, f"{root}/{uuid.uuid4().hex}.rans", len(top)
        part: int | None = None
        docs, lengths, held, n = [], [], [], 0

        def close() -> None:
            nonlocal out, at, docs, lengths, held, n
            if out is None:
                fs.create_dir(root, recursive=True)
                out = fs.open_output_stream(name)
                out.write(top)
            block = pack_block(docs, lengths, np.frombuffer(b"".join(held), "<u2"), table)
            out.write(block)
            rows.append((name, at, len(block), part, len(rows), len(docs), n))
            at += len(block)
            docs, lengths, held, n = [], [], [], 0

        for batch in batches:
            for d, x, p in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2).to_pylist(), strict=True):
                part = p
                data = x.as_py()
                docs.append(d)
                lengths.append(len(data) // 2)
                held.append(data)
                n += len(data) // 2
                if n >= BLOCK_IDS:
                    close()
        if docs:
            close()
        if out is not None:
            out.close()
        names = ["file", "at", "size", "part", "block", "documents", "tokens"]
        yield pa.RecordBatch.from_arrays(
            [pa.array([r[i] for r in rows], pa.string() if not i else pa.int64()) for i in range(7)], names=names
        )

    order = (F.col("doc_id"), F.crc32("ids"))
    ordered = tokens.repartitionByRange(*order).sortWithinPartitions(*order, "ids")
    placed = ordered.select("doc_id", "ids", F.spark_partition_id().cast("long").alias("part"))
    manifest = spill(placed.mapInArrow(tidy(run), "file string, at long, size long, part long, block long, documents long, tokens long"))
    sums = manifest.groupBy("part").agg(F.sum("tokens").alias("tokens"))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row per task that wrote
    before = sums.select("part", F.coalesce(F.sum("tokens").over(earlier), F.lit(0)).alias("base"))
    own = Window.partitionBy("part").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    return manifest.join(before, "part").select(
        "file", "at", "size", "part", "block", "documents", "tokens",
        (F.col("base") + F.coalesce(F.sum("tokens").over(own), F.lit(0))).alias("start"),
    )


def read(manifest: DataFrame, uri: str, per_document, schema: str) -> DataFrame:
    """Decode every block of the manifest, each by its file's own table; per_document(doc_id, start, ids) gives a tuple per document."""
    from pyspark.sql import types as T
    from pyspark.sql.pandas.types import to_arrow_schema

    spark = manifest.sparkSession
    arrow = to_arrow_schema(T._parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = pafs.FileSystem.from_uri(uri)
        table, top = None, b""
        for batch in batches:
            for file, at, size, start in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                with fs.open_input_file(file) as f:
                    if (here := top_of(f)) != top:  # equal beginnings, with their checksum: equal tables
                        table, top = unpack_top(f), here
                    docs, lengths, ids = unpack_block(f.read_at(size, at), table)
                ends = np.cumsum(lengths, dtype=np.int64)
                rows = [per_document(d, start + int(e - n), ids[e - n : e]) for d, n, e in zip(docs, lengths.astype(np.int64), ends, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*rows, strict=True), arrow, strict=True)], schema=arrow)

    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    blocks = manifest.select("file", "at", "size", "start").repartition(n, "file", "at")
    return blocks.mapInArrow(tidy(run), schema)


def store(docs: DataFrame, tokenizer: str, vocabulary: int, end_id: int, uri: str | None = None) -> tuple[DataFrame, str]:
    """Tokenise, count, and write all documents; returns the manifest and the folder."""
    spark: SparkSession = docs.sparkSession
    uri = uri or shared_dir(spark)
    tokens = spill(tokenise(docs, tokenizer, end_id))
    freq = quantise(count_ids(tokens, vocabulary))
    return write(tokens, freq, uri), uri
