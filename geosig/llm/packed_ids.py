"""Token ids of documents, bit-packed at fixed width in files with block offsets.

File layout (all integers little-endian):

=========  =================================================================
bytes      content
=========  =================================================================
0-7        magic ``GSPACK02``
8-11       bits an id takes (uint32)
12-15      ids a block holds (uint32); every block but the last is full
16-23      number of ids (uint64)
24-31      number of documents (uint64)
32-39      byte at which the footer starts (uint64)
40-        blocks, each padded to a whole byte
footer     byte offset of each block (uint64 each), then for every document
           its id (int64, 0 where null) and the first of its ids in this file
           (uint64), then one bit a document, lowest first: set if its id is not null
=========  =================================================================

An id takes the fewest bits that hold the vocabulary. Any run of ids is read
by fetching only the blocks it touches. Files are written under a task-own name
and renamed, so a repeated task leaves the same file once.
"""

from __future__ import annotations

import os
import re
import struct
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from geosig.llm.words import Block, slices, spread, text_buffers
from geosig.session import scratch

MAGIC = b"GSPACK02"
HEADER = 40
BLOCK_IDS = 1 << 16
ENCODE_BYTES = 3 << 20
BLANK = np.arange(256) == 0x20


def min_bits(vocabulary: int) -> int:
    """Fewest bits that tell ``vocabulary`` ids apart, 1 at least."""
    return max(1, (max(vocabulary, 1) - 1).bit_length())


def pack(ids: np.ndarray, bits: int) -> bytes:
    """``ids`` at ``bits`` bits each, lowest bit first, padded to a whole byte."""
    if bits in (8, 16, 32):
        return ids.astype(f"<u{bits // 8}").tobytes()
    planes = (ids.astype(np.uint32)[:, None] >> np.arange(bits, dtype=np.uint32)) & 1
    return np.packbits(planes.astype(np.uint8).ravel(), bitorder="little").tobytes()


def unpack(data: bytes, bits: int, count: int, skip: int = 0) -> np.ndarray:
    """``count`` ids after the first ``skip`` of a packed block, as uint32."""
    if bits in (8, 16, 32):
        return np.frombuffer(data, f"<u{bits // 8}", count, skip * bits // 8).astype(np.uint32)
    planes = np.unpackbits(np.frombuffer(data, np.uint8), bitorder="little")[skip * bits : (skip + count) * bits]
    return planes.reshape(count, bits).astype(np.uint32) @ (np.uint32(1) << np.arange(bits, dtype=np.uint32))


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{os.path.abspath(uri)}")


class PackedWriter:
    """Appends documents to one file."""

    def __init__(self, sink, bits: int, block_ids: int = BLOCK_IDS):
        self.sink, self.bits, self.block_ids = sink, bits, block_ids
        self.blocks: list[int] = []
        self.docs: list[int | None] = []
        self.firsts: list[int] = []
        self.n = 0
        self.pending: list[np.ndarray] = []
        self.held = 0
        self.body = bytearray()

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.docs.append(doc_id)
        self.firsts.append(self.n)
        self.n += len(ids)
        self.pending.append(ids)
        self.held += len(ids)
        if self.held >= self.block_ids:
            flat = np.concatenate(self.pending)
            whole = len(flat) // self.block_ids * self.block_ids
            for i in range(0, whole, self.block_ids):
                self._block(flat[i : i + self.block_ids])
            self.pending, self.held = [flat[whole:]], len(flat) - whole

    def _block(self, ids: np.ndarray) -> None:
        self.blocks.append(HEADER + len(self.body))
        self.body += pack(ids, self.bits)

    def close(self) -> None:
        if self.held:
            self._block(np.concatenate(self.pending))
        foot = HEADER + len(self.body)
        head = MAGIC + np.array([self.bits, self.block_ids], "<u4").tobytes() + np.array([self.n, len(self.docs), foot], "<u8").tobytes()
        self.sink.write(head)
        self.sink.write(self.body)
        valid = np.array([d is not None for d in self.docs], bool)
        docs = np.array([d or 0 for d in self.docs], "<i8")
        self.sink.write(np.array(self.blocks, "<u8").tobytes() + docs.tobytes() + np.array(self.firsts, "<u8").tobytes() + np.packbits(valid, bitorder="little").tobytes())


class PackedReader:
    """Random access to one file: reads the header, the footer, and the blocks that are asked for."""

    def __init__(self, source):
        self.source = source
        head = self._at(0, HEADER)
        if head[:8] != MAGIC:
            raise ValueError("not a packed id file")
        self.bits, self.block_ids = (int(x) for x in np.frombuffer(head, "<u4", 2, 8))
        self.n, n_docs, foot = (int(x) for x in np.frombuffer(head, "<u8", 3, 16))
        n_blocks = -(-self.n // self.block_ids)
        rest = self._at(foot, 8 * (n_blocks + 2 * n_docs) + -(-n_docs // 8))
        self.blocks = np.append(np.frombuffer(rest, "<u8", n_blocks), np.uint64(foot)).astype(np.int64)
        self.doc_ids = np.frombuffer(rest, "<i8", n_docs, 8 * n_blocks)
        self.has_id = np.unpackbits(np.frombuffer(rest, np.uint8, -1, 8 * (n_blocks + 2 * n_docs)), count=n_docs, bitorder="little").astype(bool)
        self.firsts = np.append(np.frombuffer(rest, "<u8", n_docs, 8 * (n_blocks + n_docs)), np.uint64(self.n)).astype(np.int64)

    def _at(self, offset: int, size: int) -> bytes:
        self.source.seek(offset)
        return self.source.read(size)

    def ids(self, start: int, stop: int) -> np.ndarray:
        """The ids [start, stop) of this file."""
        if stop <= start:
            return np.zeros(0, np.uint32)
        out = []
        for k in range(start // self.block_ids, (stop - 1) // self.block_ids + 1):
            low, high = max(start - k * self.block_ids, 0), min(stop - k * self.block_ids, self.block_ids)
            out.append(unpack(self._at(int(self.blocks[k]), int(self.blocks[k + 1] - self.blocks[k])), self.bits, high - low, low))
        return np.concatenate(out)

    def document(self, k: int) -> np.ndarray:
        return self.ids(int(self.firsts[k]), int(self.firsts[k + 1]))

    def documents(self, ids_at_once: int = 1 << 21) -> Iterator[tuple[int | None, np.ndarray]]:
        """Every document in file order, a bounded run of ids in memory beside the document itself."""
        k, n = 0, len(self.doc_ids)
        while k < n:
            to = max(k + 1, int(np.searchsorted(self.firsts, self.firsts[k] + ids_at_once, "right")) - 1)
            to = min(to, n)
            run = self.ids(int(self.firsts[k]), int(self.firsts[to]))
            for i in range(k, to):
                yield int(self.doc_ids[i]) if self.has_id[i] else None, run[self.firsts[i] - self.firsts[k] : self.firsts[i + 1] - self.firsts[k]]
            k = to


#: Characters whose pre-token class is the same in every Unicode version: runs of them are cut here, others by the library.
_SIMPLE = re.compile(r"(?:[A-Za-zÀ-ÖØ-öø-ÿ]+|[0-9]+|[!-&(-/:-@\[-`{-~]+|\n(?=\S))+\Z")
_CUT = re.compile(r"[A-Za-zÀ-ÖØ-öø-ÿ]+|[0-9]+|[!-&(-/:-@\[-`{-~]+|\n")
_BOUND = re.compile(r"(?<=\S) (?=\S)")
#: white space at either side of a space, or a space at an end of the text
_LOOSE = re.compile(r"\s | \s|\A | \Z")


_FEW = [struct.Struct(f"<{n}I").pack for n in range(32)]


def _byte_letters() -> dict[int, str]:
    """The printable stand-in that byte-level models use for each byte: itself where printable, else 256 and up in order."""
    out, extra = {}, 0
    for b in range(256):
        if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b <= 0xFF:
            out[b] = chr(b)
        else:
            out[b] = chr(256 + extra)
            extra += 1
    return out


class CachedEncoder:
    """The library's ids of whole texts, with the pieces between single spaces remembered.

    A byte-level model with the usual pre-tokenizer never joins characters over a
    single space between two other characters, so such pieces are encoded once and
    looked up afterwards. Texts that hold a special token's string go whole to the
    library. The memory is dropped when it is full, which changes no result.
    """

    def __init__(self, path: str, most: int = 300_000):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.vocabulary = self.tokenizer.get_vocab_size(with_added_tokens=True)
        self.most, self.pieces, self.units = most, {}, {}
        self.letters = _byte_letters()
        self.space, self.model = self.letters[0x20], self.tokenizer.model

    def _raw(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _unit(self, unit: str, keep: bool = True) -> bytes:
        got = self.units.get(unit)
        if got is None:
            raw = unit.encode()
            mapped = self.space + unit[1:] if raw[0] == 32 and len(raw) == len(unit) and unit[1:].isalpha() else "".join(map(self.letters.__getitem__, raw))
            ids = [t.id for t in self.model.tokenize(mapped)]
            got = _FEW[len(ids)](*ids) if len(ids) < len(_FEW) else np.array(ids, "<u4").tobytes()
            if keep:
                self.units[unit] = got
        return got

    def _piece(self, piece: str, spaced: bool) -> bytes:
        if piece.isascii() and piece.isalpha():
            return self._unit(" " + piece if spaced else piece, False)
        if _SIMPLE.match(piece):
            units = _CUT.findall(piece)
            if spaced:
                units[0] = " " + units[0]
            return b"".join(map(self._unit, units))
        return self._raw(" " + piece if spaced else piece)

    def encode_bytes(self, text: str) -> bytes:
        """Ids of a text as little-endian uint32."""
        if not text:
            return b""
        if any(s in text for s in self.special):
            return self._raw(text)
        parts = text.split(" ")
        if _LOOSE.search(text):
            parts = _BOUND.split(text)
        pieces, known = self.pieces, self.pieces.get
        if len(pieces) > self.most:
            pieces.clear()
        if len(self.units) > self.most:
            self.units.clear()
        out = [known(p) for p in parts[1:]]
        if None in out:
            for i, x in enumerate(out):
                if x is None:
                    p = parts[i + 1]
                    out[i] = x = self._piece(p, True)
                    if len(p) < 64:
                        pieces[p] = x
        return self._piece(parts[0], False) + b"".join(out)

    def encode_block(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of many texts one after the other, and how many each has.

        Pieces are told apart by hash, so each distinct one is looked up once a block.
        """
        block = Block(data, offsets, BLANK)
        n, raw = len(block), block.bytes.tobytes()
        if not len(block.start):
            return np.zeros(0, "<u4"), np.zeros(n, np.int64)
        opening = np.zeros(len(block.start), bool)
        opening[block.first[:-1][block.n_words > 0]] = True
        _, at, which = np.unique(block.hashes() ^ opening.astype(np.uint64), return_index=True, return_inverse=True)
        values, loose = [], np.zeros(len(at), bool)
        known, special = self.pieces.get, [x for x in (x.encode() for x in self.special) if x in raw]
        if len(self.pieces) > self.most:
            self.pieces.clear()
        if len(self.units) > self.most:
            self.units.clear()
        for k, (a, b, first) in enumerate(zip(block.start[at].tolist(), block.end[at].tolist(), opening[at].tolist(), strict=True)):
            key = raw[a:b]
            value = None if first else known(key)
            if value is None:
                piece = key.decode()
                plain = 32 < key[0] < 128 and 32 < key[-1] < 128
                if (not plain and (piece[0].isspace() or piece[-1].isspace())) or (special and any(x in key for x in special)):
                    loose[k], value = True, b""
                else:
                    value = self._piece(piece, not first)
                    if not first and b - a < 64:
                        self.pieces[key] = value
            values.append(value)
        sizes = np.fromiter(map(len, values), np.int64, len(values)) // 4
        starts = np.cumsum(sizes) - sizes
        many = sizes[which]
        flat = np.frombuffer(b"".join(values), "<u4")[spread(starts[which], many)]
        total = np.concatenate([[0], np.cumsum(many)])[block.first]
        # every blank must stand alone between two pieces, else the library sees the text whole
        blanks = np.diff(np.concatenate([[0], np.cumsum(BLANK[block.bytes])])[block.offsets])
        odd = (blanks != np.maximum(block.n_words - 1, 0)) | any(" " in x for x in self.special)
        odd[np.searchsorted(block.first, np.flatnonzero(loose[which]), "right") - 1] = True
        counts = np.diff(total)
        if not odd.any():
            return flat, counts
        parts = []
        for d in range(n):
            ids = np.frombuffer(self.encode_bytes(raw[block.offsets[d] : block.offsets[d + 1]].decode()), "<u4") if odd[d] else flat[total[d] : total[d + 1]]
            parts.append(ids)
            counts[d] = len(ids)
        return np.concatenate(parts), counts

    def encode(self, text: str) -> np.ndarray:
        return np.frombuffer(self.encode_bytes(text), "<u4")


_ENCODERS: dict[str, CachedEncoder] = {}


def encoder(path: str) -> CachedEncoder:
    """One encoder a worker process and vocabulary file."""
    if path not in _ENCODERS:
        _ENCODERS[path] = CachedEncoder(path)
    return _ENCODERS[path]


MANIFEST = "shard int, path string, n_docs long, n_ids long"


def write_packed(docs: DataFrame, folder: str, tokenizer_path: str, end_id: int | None = 0, file_ids: int = 1 << 24, shards: int | None = None) -> DataFrame:
    """Encode ``docs`` (doc_id, text) into packed files in ascending doc_id order; the manifest, one row a file.

    Rows are range-partitioned by doc_id, so file order is document order. A null
    text is empty; rows with a null doc_id come first. ``end_id`` is appended to each document
    (None: nothing). A file holds about ``file_ids`` ids; a task may write several.
    Extra columns are ignored.
    """
    spark = docs.sparkSession
    bits = min_bits(encoder(tokenizer_path).vocabulary)
    shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = docs.select("doc_id", "text").repartitionByRange(shards, "doc_id").sortWithinPartitions("doc_id")

    def write(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        part, attempt = context.partitionId(), context.taskAttemptId()
        fs, root = open_fs(folder)
        fs.create_dir(root, recursive=True)
        coder, tail = encoder(tokenizer_path), np.array([] if end_id is None else [end_id], "<u4")
        made, writer, sink = [], None, None

        def finish():
            writer.close()
            sink.close()
            final = f"{root}/ids-{part:06d}-{len(made):04d}.gsp"
            fs.move(f"{final}.{attempt}", final)
            made.append((part * 10_000 + len(made), final, len(writer.docs), writer.n))

        for batch in batches:
            ids_of = batch.column(0).to_pylist()
            data, offsets = text_buffers(batch.column(1))
            for a, b in slices(offsets, ENCODE_BYTES):
                flat, counts = coder.encode_block(data, offsets[a : b + 1])
                ends = np.cumsum(counts)
                for doc_id, start, end in zip(ids_of[a:b], (ends - counts).tolist(), ends.tolist(), strict=True):
                    if writer is None:
                        sink = fs.open_output_stream(f"{root}/ids-{part:06d}-{len(made):04d}.gsp.{attempt}")
                        writer = PackedWriter(sink, bits)
                    writer.add(doc_id, np.concatenate([flat[start:end], tail]))
                    if writer.n >= file_ids:
                        finish()
                        writer = None
        if writer is not None:
            finish()
        yield pa.RecordBatch.from_arrays([pa.array([m[i] for m in made], t) for i, t in enumerate((pa.int32(), pa.string(), pa.int64(), pa.int64()))], ["shard", "path", "n_docs", "n_ids"])

    manifest = spark.createDataFrame([], MANIFEST) if shards < 1 else ordered.mapInArrow(write, MANIFEST)
    target = f"{folder}/manifest"
    manifest.write.parquet(target)
    return spark.read.schema(MANIFEST).parquet(target)


DIGEST = "doc_id long, start long, n_tokens long, ids_crc32 long"


def read_digests(manifest: DataFrame, folder: str) -> DataFrame:
    """What the files of a manifest hold, read back: doc_id, start, n_tokens, crc32 of the ids as uint32."""
    files = manifest.select("shard", "path", "n_ids").withColumn("base", F.coalesce(F.sum("n_ids").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    spread_out = files.repartition(int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")), "shard").select("path", "base")

    def read(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, _ = open_fs(folder)
        for batch in batches:
            for path, base in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                with fs.open_input_file(path) as source:
                    reader = PackedReader(source)
                    rows = [(d, len(ids), zlib.crc32(np.ascontiguousarray(ids, "<u4"))) for d, ids in reader.documents()]
                    start = base + reader.firsts[:-1]
                columns = [[r[0] for r in rows], start, [r[1] for r in rows], [r[2] for r in rows]]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return spread_out.mapInArrow(read, DIGEST)


def packed_ids(docs: DataFrame, tokenizer_path: str, folder: str | None = None) -> DataFrame:
    """Write packed files for ``docs`` under the shared folder and return their digest, one row a document.

    Equal or null doc_ids keep all their rows, in any order among themselves. An empty
    table gives no files and no rows.
    """
    folder = folder or scratch(docs.sparkSession, "packed")
    return read_digests(write_packed(docs, folder, tokenizer_path), folder)
