"""SentencePiece encoding and decoding over a relational lattice.

Texts are cut into words that keep the spaces before them, and words into parts wherever no piece of the model holds the two
characters beside the cut, so that the best path of a word is that of its parts. Documents are gathered, in the order of their
partition, into chunks of bounded size. Each chunk asks for its distinct parts; every distinct one of at most WORD characters
goes once through the lattice of the whole corpus: its substrings of bounded length are exploded, equi-joined to the piece
table, grouped by part as lattice edges, and the best path is folded with a higher-order aggregate. Paths are joined back to the
chunks that asked, and meet the chunk's documents there. The best path of a longer part is found where its chunk is, by the
same rule with one entry a character. A path has the highest sum of piece scores; of equal ones that with the longer last
piece. A character that is no piece becomes its UTF-8 bytes, so decoding gives back any text exactly.

Defined results: null text has null ids, empty text none; a model with pieces that go on after a word's end, or that hold a
space, is refused; U+2581 in a text is not a space and becomes bytes; rows are returned one for one; other columns are kept,
but for one of the name of the column that is added (``ids``, ``decoded``), which is replaced.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from anonspark.llm.common import release, small_batches, spread

#: Characters of the longest parts that go through the lattice of the whole corpus.
WORD = 127
UNITS = re.compile(r" *[^ \n▁]+|\n|▁| +")
#: Text bytes at which a chunk is closed; its documents meet their paths in one task. A longer document is a chunk of its own.
CHUNK_BYTES = 14_000_000
#: Text bytes that are compressed together, and rows of answers.
BLOB_BYTES, ANSWER_ROWS = 2_000_000, 100_000
#: Input bytes for each partition of the lattice, whose edges are sorted in memory, and partitions at most.
LATTICE_BYTES, LATTICE_PARTITIONS = 1_000_000, 50_000
#: Characters below this have a table of their pairs.
LOW = 1024
#: Pieces that may be broadcast as the lattice's join table.
MAX_PIECES = 1_000_000


class Pieces:
    """A SentencePiece model's table: pieces, scores, and the ids of single bytes."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        if n > MAX_PIECES:
            raise ValueError(f"more than {MAX_PIECES} pieces")
        self.names = [model.id_to_piece(i) for i in range(n)]
        self.bytes = {int(p[3:5], 16): i for i, p in enumerate(self.names) if model.is_byte(i)}
        special = [model.is_byte(i) or model.is_control(i) or model.is_unknown(i) for i in range(n)]
        # Pieces that merges don't reach have a score of about -1e9; they stay the last choice.
        self.rows = [(p, i, float(model.get_score(i))) for i, p in enumerate(self.names) if not special[i]]
        self.longest = max(len(p) for p, _, _ in self.rows)
        self.fallback = min(s for _, _, s in self.rows) * 2 - 10
        self.best_of = {p: (s, i) for p, i, s in self.rows}
        self.longest_by_first: dict[str, int] = {}
        for p in self.best_of:
            self.longest_by_first[p[0]] = max(len(p), self.longest_by_first.get(p[0], 1))
            if "▁" in p.lstrip("▁") or ("\n" in p and p != "\n") or " " in p:
                raise ValueError(f"piece {p!r} goes on after a word's end or holds a space")
        # Pairs of characters that some piece holds side by side: a table of the low ones, and the others in order.
        pairs = {p[i - 1 : i + 1].replace("▁", " ") for p in self.best_of for i in range(1, len(p))}
        self.low = np.zeros((LOW, LOW), dtype=bool)
        for a, b in pairs:
            if ord(a) < LOW and ord(b) < LOW:
                self.low[ord(a), ord(b)] = True
        self.high = np.array(sorted(ord(a) << 32 | ord(b) for a, b in pairs if max(a, b) >= chr(LOW)), dtype=np.int64)
        self.of_id = [p.replace("▁", " ").encode() for p in self.names]
        for b, i in self.bytes.items():
            self.of_id[i] = bytes([b])

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "piece string, id int, score double")

    def lengths(self, spark: SparkSession) -> DataFrame:
        """Of each three characters that begin a piece, the lengths worth a look-up."""
        by_start: dict[str, set] = {}
        for p in self.best_of:
            if len(p) > 2:
                by_start.setdefault(p[:3], {1, 2}).add(len(p))
        return spark.createDataFrame([(s, sorted(n)) for s, n in by_start.items()], "head string, sizes array<int>")

    def parts(self, words: list[str]) -> tuple[list[str], np.ndarray]:
        """All words cut where no piece crosses: the parts in turn, and how many each word has, none if it is empty."""
        text = "".join(words)
        if not text:
            return [], np.zeros(len(words), dtype=np.int64)
        code = np.frombuffer(text.encode("utf-32-le"), dtype="<u4").astype(np.int64)
        a, b = code[:-1], code[1:]
        cut = ~self.low[np.minimum(a, LOW - 1), np.minimum(b, LOW - 1)]
        odd = np.flatnonzero((a >= LOW) | (b >= LOW))
        cut[odd] = ~np.isin(a[odd] << 32 | b[odd], self.high)
        ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)))
        cut[ends[(ends > 0) & (ends < len(text))] - 1] = True
        at = np.concatenate((np.flatnonzero(cut) + 1, [len(text)]))
        upto = at.tolist()
        return [text[x:y] for x, y in zip([0, *upto], upto, strict=False)], np.diff(np.searchsorted(at, ends, side="right"), prepend=0)

    def path(self, word: str) -> list[int]:
        """Edge codes of the best path, as :func:`best_paths` finds it."""
        text = word.replace(" ", "▁")
        score, start, edge = [0.0] + [-np.inf] * len(text), [0] * (len(text) + 1), [0] * (len(text) + 1)
        for at, c in enumerate(text):
            for end in range(at + 1, min(at + self.longest_by_first.get(c, 1), len(text)) + 1):
                s, i = self.best_of.get(text[at:end], (None, 0)) if word[at] != "▁" else (None, 0)
                if s is None:
                    if end > at + 1:
                        continue
                    s, i = self.fallback, -1 - ord(word[at])
                if score[at] + s > score[end]:
                    score[end], start[end], edge[end] = score[at] + s, at, i
        out, end = [], len(text)
        while end:
            out.append(edge[end])
            end = start[end]
        return out[::-1]

    def ids(self, path: list[int]) -> list[int]:
        """An edge's code is a piece's id, or -1 - code point for a character that is spelled in bytes."""
        out: list[int] = []
        for i in path:
            out += [i] if i >= 0 else [self.bytes[b] for b in chr(-1 - i).encode()]
        return out

    def decode(self, ids) -> str:
        """The text of the ids of a whole document."""
        of_id = self.of_id
        return b"".join(map(of_id.__getitem__, ids)).decode()[1:]


def units(text: str) -> list[str]:
    """Words with the spaces before them; one space is put before the text."""
    return UNITS.findall(" " + text) if text else []


def units_of(texts: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(distinct words, one of them empty perhaps, the number of each word of all texts in turn, where each text's words end). Texts
    are cut before each space and around each line end, by Arrow, where that gives their words."""
    texts = pc.fill_null(texts, "")
    cut = next(c for c in map(chr, range(0x110000)) if not pc.any(pc.match_substring(texts, c), min_count=0).as_py())
    joined = pc.binary_join_element_wise(pa.scalar(" "), texts, "")
    for mark, apart in ((" ", cut + " "), ("\n", cut + "\n" + cut)):
        joined = pc.replace_substring(joined, mark, apart)
    joined = pc.if_else(pc.equal(texts, ""), "", joined)
    odd = pc.or_(pc.starts_with(texts, " "), pc.or_(pc.match_substring(texts, "  "), pc.match_substring(texts, "▁")))
    if pc.any(odd, min_count=0).as_py():
        joined = pc.replace_with_mask(joined, odd, pa.array([cut.join(units(t)) for t in texts.filter(odd).to_pylist()], joined.type))
    lists = pc.split_pattern(joined, cut)
    coded = lists.flatten().dictionary_encode()
    return coded.dictionary.to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy(), np.cumsum(pc.list_value_length(lists).to_numpy(), dtype=np.int64)


def best_paths(words: DataFrame, pieces: Pieces) -> DataFrame:
    """word, path (array of edge codes) of each of the distinct words, which have at most WORD characters."""
    spark = words.sparkSession
    # Piece tables write a space as U+2581; that character itself is no space, so the two change places.
    spans = words.select("word", F.translate("word", " ▁", "▁ ").alias("text")).select("word", "text", F.explode(F.sequence(F.lit(0), F.length("word") - 1)).alias("start"))
    spans = spans.select("word", "start", F.expr(f"substring(text, start + 1, {pieces.longest})").alias("tail"))
    spans = spans.withColumn("head", F.substring("tail", 1, 3)).join(F.broadcast(pieces.lengths(spark)), "head", "left")
    spans = spans.select("word", "start", "tail", F.explode(F.coalesce("sizes", F.array(F.lit(1), F.lit(2)))).alias("n")).filter(F.col("n") <= F.length("tail"))
    spans = spans.select("word", "start", "n", F.expr("substring(tail, 1, n)").alias("piece"))
    edges = spans.join(F.broadcast(pieces.table(spark)), "piece", "left").filter((F.col("n") == 1) | F.col("id").isNotNull())
    code = F.coalesce("id", -1 - F.ascii(F.translate("piece", " ▁", "▁ "))).cast("long").bitwiseAND(F.lit(0xFFFFFFFF))
    # An edge's end, start and code in one number, which sorts by end, then start.
    place = F.shiftleft((F.col("start") + F.col("n")).cast("long"), 48).bitwiseOR(F.shiftleft(F.col("start").cast("long"), 32)).bitwiseOR(code)
    edge = F.struct(place.alias("place"), F.coalesce("score", F.lit(pieces.fallback)).alias("score"))
    lattice = edges.groupBy("word").agg(F.array_sort(F.collect_list(edge)).alias("edges"))
    none = F.array(F.struct(F.lit(0.0).alias("score"), F.array().cast("array<int>").alias("path")))

    def take(best, e):
        end = F.shiftright(e["place"], 48).cast("int")
        before = F.get(best, F.shiftright(e["place"], 32).bitwiseAND(F.lit(0xFFFF)).cast("int"))
        code = F.shiftright(F.shiftleft(e["place"], 32), 32).cast("int")
        new = F.struct((before["score"] + e["score"]).alias("score"), F.concat(before["path"], F.array(code)).alias("path"))
        return (
            F.when(F.size(best) <= end, F.concat(best, F.array(new)))
            .when(before["score"] + e["score"] > F.get(best, end)["score"], F.concat(F.slice(best, 1, end), F.array(new)))
            .otherwise(best)
        )

    return lattice.select("word", F.aggregate("edges", none, take, lambda best: F.element_at(best, -1)["path"]).alias("path"))


def _chunked(batches, chunk_bytes: int):
    """(chunk, batch) of runs of rows that belong together: of one chunk, and of about BLOB_BYTES of text."""
    from pyspark import TaskContext

    first, number, held = TaskContext.get().partitionId() << 32, 0, 0
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        begin = blob = 0
        for i, n in enumerate(size.tolist()):
            if i > begin and (held + n > chunk_bytes or blob + n > BLOB_BYTES):
                yield first + number, batch.slice(begin, i - begin)
                begin, blob = i, 0
            if held + n > chunk_bytes and held:
                number, held = number + 1, 0
            held, blob = held + n, blob + n
        if begin < batch.num_rows:
            yield first + number, batch.slice(begin)


def _pack(chunk_bytes: int):
    """(chunk, blob, size) of some documents of a chunk: their columns as compressed Arrow, so that the shuffle moves few bytes."""

    def run(batches):
        for chunk, part in _chunked(batches, chunk_bytes):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, part.schema) as writer:
                writer.write_batch(part)
            raw = sink.getvalue()
            yield pa.RecordBatch.from_arrays([pa.array([chunk], pa.int64()), pa.array([pa.Codec("zstd", 6).compress(raw, asbytes=True)], pa.binary()), pa.array([raw.size], pa.int64())], names=["chunk", "blob", "size"])
        release()

    return run


def _ask(shared, chunk_bytes: int):
    """(chunk, word) of each distinct part of a chunk that goes through the lattice."""

    def asked(chunk, words):
        words.discard("")
        whole, seen = list(words), set()
        words.clear()
        for k in range(0, len(whole), 20_000):
            seen.update(shared.value.parts(whole[k : k + 20_000])[0])
        del whole
        part = pa.array(sorted(p for p in seen if len(p) <= WORD), pa.string())
        del seen
        for k in range(0, len(part), 50_000):
            rows = part[k : k + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(rows), chunk), pa.int64()), rows], names=["chunk", "word"])

    def run(batches):
        release()
        words: set[str] = set()
        last = None
        for chunk, part in _chunked(batches, chunk_bytes):
            if chunk != last and words:
                yield from asked(last, words)
                words = set()
            last = chunk
            words.update(units_of(part.column("text"))[0])
        if words:
            yield from asked(last, words)
        release()

    return run


def _planes(*arrays) -> bytes:
    """32-bit integers, bytes of the same weight together."""
    return np.concatenate(arrays).astype("<i4").view(np.uint8).reshape(-1, 4).T.tobytes()


def _unpacked(raw) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(words, path lengths, edge codes) of one blob of answers."""
    n, m = np.frombuffer(raw, dtype="<i8", count=2).tolist()
    ints = np.frombuffer(raw, dtype=np.uint8, count=4 * (2 * n + m), offset=16).reshape(4, -1).T.copy().view("<i4").ravel()
    text, ends = bytes(raw)[16 + 4 * (2 * n + m) :].decode(), np.cumsum(ints[:n]).tolist()
    return [text[a:b] for a, b in zip([0, *ends], ends, strict=False)], ints[n : 2 * n], ints[2 * n :]


def _answer(batches):
    """Of some rows (chunk, word, path), those of each chunk together: words, path lengths and edge codes, compressed."""

    def packed(held):
        table = pa.Table.from_batches(held).combine_chunks().sort_by([("chunk", "ascending"), ("word", "ascending")])
        chunk = table.column("chunk").to_numpy()
        cuts = np.flatnonzero(np.diff(chunk, prepend=chunk[0] - 1))
        chunks, blobs, sizes = [], [], []
        for a, b in zip(cuts.tolist(), [*cuts[1:].tolist(), len(chunk)], strict=True):
            part = table.slice(a, b - a)
            words = "".join(part.column("word").to_numpy().tolist()).encode()
            long, path = pc.utf8_length(part.column("word")).to_numpy(), pc.list_value_length(part.column("path")).to_numpy()
            flat = pc.list_flatten(part.column("path")).to_numpy()
            raw = np.array([len(long), len(flat)], dtype="<i8").tobytes() + _planes(long, path, flat) + words
            chunks.append(int(chunk[a]))
            blobs.append(pa.compress(raw, codec="zstd", asbytes=True))
            sizes.append(len(raw))
        return pa.RecordBatch.from_arrays([pa.array(chunks, pa.int64()), pa.array(blobs, pa.binary()), pa.array(sizes, pa.int64())], names=["chunk", "blob", "size"])

    held, rows = [], 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= ANSWER_ROWS:
            yield packed(held)
            held, rows = [], 0
    if rows:
        yield packed(held)
    del held
    release()


def _blobs(table: pa.Table):
    for blob, size in zip(table.column("blob"), table.column("size").to_pylist(), strict=True):
        yield pa.decompress(blob.as_buffer(), decompressed_size=size, codec="zstd")


class _Paths:
    """Ids of the words of one chunk, from the answers to its parts; a part without an answer is worked out here."""

    def __init__(self, pieces: Pieces, answers: pa.Table):
        self.pieces, self.index, sizes, flats = pieces, {}, [], []
        for raw in _blobs(answers):
            words, size, flat = _unpacked(raw)
            self.index.update(zip(words, range(len(self.index), len(self.index) + len(words)), strict=True))
            sizes.append(size)
            flats.append(flat)
        self._put(np.concatenate([*sizes, np.empty(0, np.int32)]), np.concatenate([*flats, np.empty(0, np.int32)]))
        #: Of each known word its number, and of that the parts.
        self.word: dict[str, int] = {}
        self.part, self.parts = np.empty(0, np.int32), np.empty(0, np.int32)

    def _put(self, size: np.ndarray, flat: np.ndarray) -> None:
        """Edge codes to ids: characters that are spelled in bytes take several."""
        odd = np.flatnonzero(flat < 0)
        if len(odd):
            spelled = [self.pieces.ids([c]) for c in flat[odd].tolist()]
            spread = np.ones(len(flat), dtype=np.int64)
            spread[odd] = [len(x) for x in spelled]
            begin = np.concatenate(([0], np.cumsum(spread)))
            ends = np.concatenate(([0], np.cumsum(size)))
            size = np.diff(begin[ends])
            flat = np.repeat(flat, spread)
            at = np.repeat(begin[odd] - np.concatenate(([0], np.cumsum(spread[odd])[:-1])), spread[odd]) + np.arange(spread[odd].sum())
            flat[at] = [i for x in spelled for i in x]
        self.count, self.flat = size.astype(np.int64), flat.astype(np.int32)
        self.first = np.cumsum(self.count) - self.count

    def _learn(self, words: list[str]) -> None:
        parts, of_word = self.pieces.parts(words)
        missing = [p for p in dict.fromkeys(parts) if p not in self.index]
        if missing:
            self.index.update(zip(missing, range(len(self.index), len(self.index) + len(missing)), strict=True))
            found = [self.pieces.ids(self.pieces.path(p)) for p in missing]
            count = np.array([len(x) for x in found], dtype=np.int64)
            self.first = np.concatenate((self.first, len(self.flat) + np.cumsum(count) - count))
            self.count = np.concatenate((self.count, count))
            self.flat = np.concatenate((self.flat, np.array([i for x in found for i in x], dtype=np.int32)))
        number = np.fromiter(map(self.index.__getitem__, parts), dtype=np.int32, count=len(parts))
        self.part = np.concatenate((self.part, number))
        self.parts = np.concatenate((self.parts, of_word.astype(np.int32)))

    def ids(self, texts: pa.Array) -> pa.Array:
        word, (known, number, ends) = self.word, units_of(texts)
        new = [u for u in known if u not in word]
        word.update(zip(new, range(len(word), len(word) + len(new)), strict=True))
        self._learn(new)
        number = np.fromiter(map(word.__getitem__, known), dtype=np.int64, count=len(known))[number]
        ends = np.concatenate(([0], ends))
        begin = np.cumsum(self.parts, dtype=np.int64) - self.parts
        of_word = self.parts[number].astype(np.int64)
        part = self.part[spread(begin[number], of_word)]
        count = self.count[part]
        ids = self.flat[spread(self.first[part], count)]
        upto = np.concatenate(([0], np.cumsum(count)))[np.concatenate(([0], np.cumsum(of_word)))[ends]]
        return pa.ListArray.from_arrays(pa.array(upto, pa.int32()), pa.array(ids, pa.int32()), mask=pc.is_null(texts))


def encode(spark: SparkSession, docs: DataFrame, model_path: str, chunk_bytes: int = CHUNK_BYTES, round_trip: bool = False) -> DataFrame:
    """``docs`` with ids, and with ``round_trip`` also decoded, the text of the ids, in the same pass."""
    pieces, added = Pieces(model_path), ["ids", "decoded"] if round_trip else ["ids"]
    small_batches(spark)
    docs = docs.select(*[c for c in docs.columns if c.lower() not in added])
    rest = docs.columns
    shared = spark.sparkContext.broadcast(pieces)
    size = int(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())  # a table that Spark knows nothing of has 2**63
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(LATTICE_PARTITIONS, -(-size // LATTICE_BYTES)) if size < 1 << 60 else 1)
    # Both sides read docs alike, so that their chunks are the same ones.
    dealt = docs.mapInArrow(_pack(chunk_bytes), "chunk long, blob binary, size long")
    asked = docs.mapInArrow(_ask(shared, chunk_bytes), "chunk long, word string").repartition(parts, "word")
    # The filter keeps the chunk among the columns, so that one shuffle serves both the lattice and the join.
    words = asked.groupBy("word").agg(F.min("chunk").alias("chunk")).filter("chunk >= 0").select("word")
    paths = best_paths(words, pieces)
    answers = asked.join(paths.hint("shuffle_hash"), "word").select("chunk", "word", "path").mapInArrow(_answer, "chunk long, blob binary, size long")

    def meet(left: pa.Table, right: pa.Table) -> pa.Table:
        release()
        paths, tables = _Paths(shared.value, right), []
        for raw in _blobs(left):
            for part in pa.ipc.open_stream(raw):
                ids = paths.ids(part.column("text"))
                tables.append(pa.Table.from_batches([part]).append_column("ids", ids))
                if round_trip:
                    tables[-1] = tables[-1].append_column("decoded", _decoded(shared.value, ids))
        del paths
        release()
        return pa.concat_tables(tables) if tables else pa.table({f: [] for f in [*rest, *added]})

    more = [StructField("ids", ArrayType(IntegerType())), StructField("decoded", StringType())][: len(added)]
    return dealt.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(meet, StructType([*docs.schema.fields, *more]))


def _decoded(pieces: Pieces, ids: pa.Array) -> pa.Array:
    """Texts; of one row at a time the ids are Python numbers, which are far larger."""
    flat, ends, none = ids.values.to_numpy(zero_copy_only=False), ids.offsets.to_numpy().tolist(), ids.is_null().to_pylist()
    return pa.array([None if n else pieces.decode(flat[a:b].tolist()) for a, b, n in zip(ends, ends[1:], none, strict=False)], pa.string())


def decode(docs: DataFrame, model_path: str) -> DataFrame:
    """``docs`` with decoded: the text of ids."""
    shared = docs.sparkSession.sparkContext.broadcast(Pieces(model_path))
    docs = docs.select(*[c for c in docs.columns if c.lower() != "decoded"])

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, _decoded(shared.value, batch.column("ids"))], names=[*batch.schema.names, "decoded"])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField("decoded", StringType())]))
