"""Token ids in sorted-string-table files.

A file holds documents by ascending identifier: data blocks of prefix-compressed keys with their token ids, a sparse
index of each block's first key, a Bloom filter over the keys, and a footer of fixed length that says where these lie.
A lookup reads footer, index and filter, finds one block by binary search in the index, and reads only that block.

File layout (integers little-endian; varint: 7 bits a byte, low first):
  block   entries of: varint shared bytes with the key before, varint other bytes of the key, varint bytes of the value,
          the key's other bytes, the value: one byte for the width, 2 or 4, then the ids in that width, the smaller where all
          fit. The first entry of a block shares nothing.
  index   for each block: u32 length of its first key, the key, u64 offset, u32 length
  filter  u32 number of hashes, then the bits
  footer  u64 offset of the index, u64 of the filter, u64 number of documents, u64 number of ids, 8 bytes of signature
A key is 9 bytes: 0 for a null identifier or else 1, then the identifier plus 2**63, big-endian, so keys sort as numbers.

Defined results: null text counts as empty and has the end id alone; rows that repeat an identifier are kept one by one,
by their text; no rows give no files; equal rows of one identifier are written by one task. Files are read by ranges, so a
document or file may be of any length.
"""

from __future__ import annotations

import re
import struct
import uuid
import zlib
from bisect import bisect_left

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from anonspark.llm.common import new_folder, release, small_batches, spread, worker_cache

SIGNATURE = b"TOKSST01"
FOOTER = "<QQQQ8s"
FOOTER_BYTES = struct.calcsize(FOOTER)
END_ID = 0
#: Bytes of values at which a block, and a file, is closed. A longer document is a block of its own.
BLOCK_BYTES, FILE_BYTES = 1 << 16, 1 << 23
BITS_A_KEY, HASHES = 10, 7
#: Words whose ids one worker remembers, twice as many at most; and words that are encoded as one text.
CACHE_WORDS, WORDS_AT_ONCE = 120_000, 1_000
#: White space of the tokenizer's own splitting: Unicode's, which U+001C to U+001F are not in.
_WHITE, _BLACK = r"[^\S\x1c-\x1f]", r"[\S\x1c-\x1f]"
UNITS = re.compile(f"{_WHITE}*{_BLACK}+|{_WHITE}+")
#: Texts with white space other than single spaces and line ends, in Arrow's syntax.
ODD = r"[ \n][ \n]|[\t\r\x0b\x0c\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
#: Text bytes that are encoded together.
TEXT_BYTES = 2_000_000


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _read_varint(data, at: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[at]
        at += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, at
        shift += 7


def key_of(doc_id: int | None) -> bytes:
    return b"\0" * 9 if doc_id is None else b"\1" + (doc_id + (1 << 63)).to_bytes(8, "big")


def id_of(key: bytes) -> int | None:
    return int.from_bytes(key[1:], "big") - (1 << 63) if key[0] else None


def _bits(key: bytes, n: int) -> list[int]:
    a, b = zlib.crc32(key), zlib.crc32(key, 0x5BD1E995) | 1
    return [(a + i * b) % n for i in range(HASHES)]


class Writer:
    """Takes documents by ascending key; ``close`` gives the file's bytes."""

    def __init__(self):
        self.parts, self.index, self.keys, self.size, self.ids = [], [], [], 0, 0
        self._block, self._first, self._last = bytearray(), b"", b""

    def add(self, key: bytes, ids: bytes) -> None:
        if len(self._block) >= BLOCK_BYTES:
            self._flush()
        shared = 0
        if self._block:
            while shared < len(key) and key[shared] == self._last[shared]:
                shared += 1
        else:
            self._first = key
        self.ids += len(ids) // 4
        wide = np.frombuffer(ids, dtype="<u4")
        ids = b"\2" + wide.astype("<u2").tobytes() if not len(wide) or wide.max() < 1 << 16 else b"\4" + ids
        self._block += _varint(shared) + _varint(len(key) - shared) + _varint(len(ids)) + key[shared:] + ids
        self._last = key
        self.keys.append(key)

    def _flush(self) -> None:
        if self._block:
            self.index.append((self._first, self.size, len(self._block)))
            self.parts.append(bytes(self._block))
            self.size += len(self._block)
            self._block = bytearray()

    def full(self) -> bool:
        return self.size + len(self._block) >= FILE_BYTES

    def close(self) -> bytes:
        self._flush()
        index = b"".join(struct.pack("<I", len(k)) + k + struct.pack("<QI", at, n) for k, at, n in self.index)
        bits = max(64, -(-len(self.keys) * BITS_A_KEY // 8) * 8)
        bloom = np.zeros(bits, dtype=bool)
        for k in self.keys:
            bloom[_bits(k, bits)] = True
        bloom = struct.pack("<I", HASHES) + np.packbits(bloom, bitorder="little").tobytes()
        footer = struct.pack(FOOTER, self.size, self.size + len(index), len(self.keys), self.ids, SIGNATURE)
        return b"".join([*self.parts, index, bloom, footer])


class Bytes:
    """A file that is held in memory, read by ranges."""

    def __init__(self, data):
        self.data = memoryview(data).cast("B")
        self.size = len(self.data)

    def read(self, at: int, n: int) -> bytes:
        return bytes(self.data[at : at + n])


class Stored:
    """A file in the shared folder, read by ranges; ``taken`` counts the bytes."""

    def __init__(self, folder: str, name: str):
        store, root = _store(folder)
        self.file = store.open_input_file(f"{root}/{name}")
        self.size, self.taken = self.file.size(), 0

    def read(self, at: int, n: int) -> bytes:
        self.taken += n
        return self.file.read_at(n, at)


class Reader:
    """Over one file, of which it holds index and filter."""

    def __init__(self, source):
        self.source = source = source if hasattr(source, "read") else Bytes(source)
        self.index_at, self.filter_at, self.documents, self.ids, signature = struct.unpack(FOOTER, source.read(source.size - FOOTER_BYTES, FOOTER_BYTES))
        if signature != SIGNATURE:
            raise ValueError("not a token table")
        tail = source.read(self.index_at, source.size - FOOTER_BYTES - self.index_at)
        self.bits, self.index, at, end = tail[self.filter_at - self.index_at + 4 :], [], 0, self.filter_at - self.index_at
        while at < end:
            n = struct.unpack_from("<I", tail, at)[0]
            self.index.append((tail[at + 4 : at + 4 + n], *struct.unpack_from("<QI", tail, at + 4 + n)))
            at += 16 + n

    def _block(self, at: int, size: int):
        data, key, at = memoryview(self.source.read(at, size)), b"", 0
        while at < size:
            shared, at = _read_varint(data, at)
            own, at = _read_varint(data, at)
            n, at = _read_varint(data, at)
            key = key[:shared] + bytes(data[at : at + own])
            at += own
            yield key, np.frombuffer(data[at + 1 : at + n], dtype=f"<u{data[at]}").astype("<u4")
            at += n

    def __iter__(self):
        for _, at, size in self.index:
            yield from self._block(at, size)

    def may_have(self, doc_id: int | None) -> bool:
        return all(self.bits[b >> 3] >> (b & 7) & 1 for b in _bits(key_of(doc_id), 8 * len(self.bits)))

    def get(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every document of this identifier."""
        key, out = key_of(doc_id), []
        if not self.index or not self.may_have(doc_id):
            return out
        # An identifier that repeats may begin in the block before the first that it leads.
        i = max(0, bisect_left([k for k, _, _ in self.index], key) - 1)
        for first, at, size in self.index[i:]:
            if first > key:
                break
            out += [v for k, v in self._block(at, size) if k == key]
        return out


class Encoder:
    """Byte-level BPE of whole texts. The tokenizer's own splitting always ends a word where white space begins, so a text's
    ids are those of its words, each with the white space before it; these are remembered."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.known: dict[str, bytes] = {}
        self.before: dict[str, bytes] = {}
        size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        #: Pieces that begin with a space or a line end, by the byte-level forms of these.
        self.begins = {" ": np.zeros(size, dtype=bool), "\n": np.zeros(size, dtype=bool)}
        for piece, i in self.tokenizer.get_vocab().items():
            self.begins[" "][i], self.begins["\n"][i] = piece.startswith("\u0120"), piece.startswith("\u010a")

    def _learn(self, new: list[str]) -> None:
        rest = []
        for lead, begins in self.begins.items():
            # Words after one such character, taken as one text: each begins where a piece does with it, as no word holds it elsewhere.
            led = [w for w in new if len(w) > 1 and w[0] == lead and not w[1].isspace()]
            for k in range(0, len(led), WORDS_AT_ONCE):
                part = led[k : k + WORDS_AT_ONCE]
                ids = np.array(self.tokenizer.encode("".join(part), add_special_tokens=False).ids, dtype="<u4")
                begin = (4 * np.flatnonzero(begins[ids])).tolist()
                data = ids.tobytes()
                self.known.update(zip(part, [data[i:j] for i, j in zip(begin, [*begin[1:], len(data)], strict=True)], strict=True))
        rest = [w for w in new if w not in self.known]
        for k in range(0, len(rest), WORDS_AT_ONCE):
            part = rest[k : k + WORDS_AT_ONCE]
            for w, e in zip(part, self.tokenizer.encode_batch_fast(part, add_special_tokens=False), strict=True):
                self.known[w] = np.array(e.ids, dtype="<u4").tobytes()

    def _words(self, texts: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
        """(distinct words, the number of each word of all texts in turn, words by text)"""
        cut = next(c for c in map(chr, range(0x110000)) if c not in " \n" and not pc.any(pc.match_substring(texts, c), min_count=0).as_py())
        joined = pc.replace_substring(pc.replace_substring(texts, " ", cut + " "), "\n", cut + "\n")
        odd = pc.match_substring_regex(texts, ODD)
        if pc.any(odd, min_count=0).as_py():
            joined = pc.replace_with_mask(joined, odd, pa.array([cut.join(UNITS.findall(t)) for t in texts.filter(odd).to_pylist()], joined.type))
        lists = pc.split_pattern(joined, cut)
        coded = lists.flatten().dictionary_encode()
        return coded.dictionary.to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy(), pc.list_value_length(lists).to_numpy()

    def encode(self, texts: list[str]) -> list[bytes]:
        # A text that holds a special token is encoded whole, as the tokenizer may join or strip what is around it.
        marked = [i for i, t in enumerate(texts) if any(s in t for s in self.special)]
        plain = list(texts)
        for i in marked:
            plain[i] = ""
        words, number, count = self._words(pa.array(plain, pa.string()))
        if len(self.known) > CACHE_WORDS:  # words that come again stay, others are forgotten in time
            self.known, self.before = {}, self.known
        new = [w for w in words if w not in self.known]
        self.known.update((w, self.before[w]) for w in new if w in self.before)
        self._learn([w for w in new if w not in self.known])
        found = list(map(self.known.__getitem__, words))
        flat, size = np.frombuffer(b"".join(found), dtype="<u4"), np.fromiter(map(len, found), dtype=np.int64, count=len(found)) // 4
        ids = flat[spread((np.cumsum(size) - size)[number], size[number])]
        ends = np.concatenate(([0], np.cumsum(size[number])))[np.concatenate(([0], np.cumsum(count)))].tolist()
        out = [ids[a:b].tobytes() for a, b in zip(ends, ends[1:], strict=False)]
        for i in marked:
            out[i] = np.array(self.tokenizer.encode(texts[i], add_special_tokens=False).ids, dtype="<u4").tobytes()
        return out


def encoder(path: str) -> Encoder:
    cache = worker_cache("encoders")
    if path not in cache:
        cache[path] = Encoder(path)
    return cache[path]


def _store(folder: str):
    """(file system, path in it)"""
    import pyarrow.fs as fs

    return fs.FileSystem.from_uri(folder) if "://" in folder or folder.startswith("file:") else (fs.LocalFileSystem(), folder)


def _put(folder: str, name: str, data: bytes) -> None:
    """Write a file whole: under another name first, so that a task that runs twice never shows half of one."""
    store, root = _store(folder)
    store.create_dir(root, recursive=True)
    hidden = f"{root}/_{uuid.uuid4().hex}"
    with store.open_output_stream(hidden) as out:
        out.write(data)
    store.move(hidden, f"{root}/{name}")


def write_tables(docs: DataFrame, vocabulary_path: str, folder: str) -> DataFrame:
    """Encode and write; one row a file: name, part and number in it, documents, ids. ``docs`` has doc_id and text."""

    def run(batches):
        from pyspark import TaskContext

        part, number, writer = TaskContext.get().partitionId(), 0, Writer()

        def close():
            name = f"part-{part:06d}-{number:06d}.sst"
            _put(folder, name, writer.close())
            return pa.RecordBatch.from_pylist([{"name": name, "part": part, "number": number, "documents": len(writer.keys), "ids": writer.ids}], schema=schema)

        end = np.array([END_ID], dtype="<u4").tobytes()
        for batch in batches:
            size = np.cumsum(pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
            cuts = np.flatnonzero(np.diff(size // TEXT_BYTES, prepend=-1)).tolist()
            for a, b in zip(cuts, [*cuts[1:], batch.num_rows], strict=True):
                rows = batch.slice(a, b - a)
                texts = [t or "" for t in rows.column("text").to_pylist()]
                for doc_id, value in zip(rows.column("doc_id").to_pylist(), encoder(vocabulary_path).encode(texts), strict=True):
                    writer.add(key_of(doc_id), value + end)
                    if writer.full():
                        yield close()
                        number, writer = number + 1, Writer()
        if writer.keys:
            yield close()
        del writer
        release()

    schema = pa.schema([("name", pa.string()), ("part", pa.int32()), ("number", pa.int32()), ("documents", pa.int64()), ("ids", pa.int64())])
    small_batches(docs.sparkSession)
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    # The first characters part the texts of one identifier, in their order.
    ordered = docs.repartitionByRange(n, F.col("doc_id").asc_nulls_first(), F.substring("text", 1, 32)).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    return ordered.mapInArrow(run, "name string, part int, number int, documents long, ids long")


def read_tables(files: DataFrame, folder: str, digest: bool = False) -> DataFrame:
    """name, doc_id, place (in the file), before (ids before it), n_tokens, ids (as little-endian unsigned 32-bit, or their crc32) of
    every document. ``files`` has the names, and in file_start, if it has that, the ids before each file, which are counted too."""
    files = files.select("name", F.col("file_start").cast("long") if "file_start" in files.columns else F.lit(0).cast("long").alias("file_start"))

    def run(batches):
        for batch in batches:
            for name, before in zip(batch.column("name").to_pylist(), batch.column("file_start").to_pylist(), strict=True):
                rows, size = [], 0
                for place, (key, value) in enumerate(Reader(Stored(folder, name))):
                    rows.append((name, id_of(key), place, before, len(value), zlib.crc32(value) if digest else value.tobytes()))
                    before += len(value)
                    size += 100 if digest else value.nbytes
                    if size > 1 << 22:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)
                        rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

    schema = pa.schema([("name", pa.string()), ("doc_id", pa.int64()), ("place", pa.int64()), ("before", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.int64() if digest else pa.binary())])
    n = int(files.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return files.repartition(n, "name").mapInArrow(run, f"name string, doc_id long, place long, before long, n_tokens long, ids {'long' if digest else 'binary'}")


def names(spark: SparkSession, folder: str) -> DataFrame:
    """name of each file of a folder; only names are read."""
    return spark.read.format("binaryFile").option("pathGlobFilter", "*.sst").load(folder).select(F.element_at(F.split("path", "/"), -1).alias("name"))


def lookup(spark: SparkSession, folder: str, ids: list[int]) -> DataFrame:
    """doc_id, ids of the wanted identifiers: of each file its footer, index and filter are read, and the blocks that may hold one."""

    def run(batches):
        for batch in batches:
            for name in batch.column("name").to_pylist():
                reader = Reader(Stored(folder, name))
                for i in ids:
                    for v in reader.get(i):
                        yield pa.RecordBatch.from_pylist([{"doc_id": i, "ids": v.tolist()}], schema=pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int64()))]))

    return names(spark, folder).mapInArrow(run, "doc_id long, ids array<long>")


def token_tables(spark: SparkSession, docs: DataFrame, vocabulary_path: str, folder: str | None = None) -> DataFrame:
    """Write all documents, read them back: doc_id, start, n_tokens, ids_crc32."""
    from anonspark.llm.common import written

    folder = folder or new_folder(spark, "tokens")
    files = written(write_tables(docs, vocabulary_path, folder), "files")
    # Ids before each file: those of the parts before, one row a part, and of the part's own files before.
    parts = files.groupBy("part").agg(F.sum("ids").alias("all"))
    parts = parts.select("part", (F.sum("all").over(Window.orderBy("part")) - F.col("all")).alias("part_start"))
    inner = F.sum("ids").over(Window.partitionBy("part").orderBy("number")) - F.col("ids")
    begun = files.withColumn("inner", inner).join(parts, "part").select("name", (F.col("part_start") + F.col("inner")).alias("file_start"))
    return read_tables(begun, folder, digest=True).select("doc_id", F.col("before").alias("start"), "n_tokens", F.col("ids").alias("ids_crc32"))
