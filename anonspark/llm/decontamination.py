"""Benchmark decontamination by latent semantic retrieval.

Documents are cut into overlapping passages of 64 words. TF-IDF over the benchmark's terms, with document frequencies of
all passages, is reduced by a randomised SVD: a sketch of its Gram matrix is summed over all passages on the executors, and the
small factorisation of the sketch gives singular values and right singular vectors, of which the largest are kept; the benchmark's
own passages are rows of the same matrix, weighted so that they aren't lost beside the far larger corpus. Passages near
an item by cosine are candidates, and so is every passage around which the words carry enough of the item's idf; as the
check asks for that too, no threshold of the cosine loses a leak. A candidate is contaminated if the longest common
subsequence of words covers enough of the item and the words of its last sentence, the answer, are there too, so
reworded leaks are found as well.

Defined results: null and empty texts are clean; items without words match nothing; items of fewer than SHORT words match
only as a whole, word by word; without items every document is clean; extra columns are kept, but for ``contaminated``, ``item_id`` and
``share``, which are replaced; rows are returned one for one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, LongType, StructField, StructType

from anonspark.llm.common import slices, text_bytes, words_of

PASSAGE, STRIDE = 64, 32
#: Terms in more than this share of passages are left out, but for the rarer half of each item's, OWN_TERMS at least.
MAX_DF, OWN_TERMS = 0.002, 8
#: Kept terms of a passage that is compared by cosine; passages with fewer are found by idf coverage alone.
LEAST_TERMS = 2
#: Columns of the sketch, and how many of them are there for its accuracy only.
RANK, OVERSAMPLED = 256, 32
COSINE, IDF_SHARE, LCS_SHARE, ANSWER_SHARE, SHORT = 0.45, 0.6, 0.5, 0.5, 8
#: Share of an item's idf, that of its commonest terms, which is taken as present before a passage is looked at.
SPARE = 0.2
#: Items handled at a time; more go in further rounds.
ROUND_ITEMS = 20_000
#: Terms whose sketch rows travel together.
BLOCK = 64


def singular(y: np.ndarray, omega: np.ndarray, rank: int) -> tuple[np.ndarray, np.ndarray]:
    """The largest singular values of A, and its right singular vectors as columns, from y = AᵀAΩ: the Gram matrix is taken as
    y (Ωᵀy)⁻¹ yᵀ, moved a little from zero and back so that the middle is positive definite."""
    if not y.any():
        return np.empty(0), np.empty((len(y), 0))
    shift = 1e-10 * float(np.linalg.norm(y))
    y = y + shift * omega
    middle = omega.T @ y
    values, axes = np.linalg.eigh((middle + middle.T) / 2)
    kept = values > 1e-13 * max(values.max(initial=0.0), 1e-300)
    u, s, _ = np.linalg.svd(y @ (axes[:, kept] / np.sqrt(values[kept])), full_matrices=False)
    size = np.sqrt(np.maximum(s**2 - shift, 0.0))[:rank]
    full = size > 1e-6 * max(size.max(initial=0.0), 1e-300)
    return size[full], u[:, :rank][:, full]


class Items:
    """The benchmark's side: words, vocabulary and, once fitted, term weights and the latent basis."""

    def __init__(self, rows: list[tuple[int, str]]):
        texts = [(t or "").encode() for _, t in rows]
        word, count = words_of(texts, letters_only=True) if texts else (np.empty(0, np.uint64), np.empty(0, int))
        ends = np.cumsum(count)
        keep = [i for i, n in enumerate(count) if n]
        self.ids = [rows[i][0] for i in keep]
        self.words = [word[ends[i] - count[i] : ends[i]] for i in keep]
        self.answers = [self._answer(rows[i][1]) for i in keep]
        self.vocabulary = np.unique(np.concatenate([*self.words, np.empty(0, np.uint64)]))
        self.low = np.zeros(1 << 16, dtype=bool)
        self.low[(self.vocabulary & np.uint64(0xFFFF)).astype(int)] = True
        self.idf = self.weight = self.basis = self.latent = self.singular = None

    @staticmethod
    def _answer(text: str) -> np.ndarray:
        sentences = [s for s in text.replace("?", ".").replace("!", ".").replace("\n", ".").split(".") if s.strip()]
        return np.unique(words_of([sentences[-1].encode()], letters_only=True)[0]) if sentences else np.empty(0, np.uint64)

    def terms(self, word: np.ndarray) -> np.ndarray:
        """Index in the vocabulary, -1 for other words."""
        out = np.full(len(word), -1)
        at = np.flatnonzero(self.low[(word & np.uint64(0xFFFF)).astype(np.int64)])
        k = np.searchsorted(self.vocabulary, word[at])
        k[k == len(self.vocabulary)] = 0
        same = self.vocabulary[k] == word[at]
        out[at[same]] = k[same]
        return out

    def weigh(self, frequency: np.ndarray, passages: int) -> None:
        self.idf = idf = np.log((1 + passages) / (1 + frequency)) + 1
        keep = frequency <= MAX_DF * passages
        for w in self.words:
            t = np.unique(self.terms(w))
            keep[t[np.argsort(-idf[t], kind="stable")][: max(OWN_TERMS, len(t) // 2)]] = True
        self.weight = np.where(keep, idf, 0.0).astype(np.float32)
        self._post()

    def _post(self) -> None:
        """Of each item the rarest terms that carry all but SPARE of its idf, and how much of theirs a leak must have."""
        self.rare, self.mass, self.need = [], [], np.zeros(len(self.words))
        for i, w in enumerate(self.words):
            t, n = np.unique(self.terms(w), return_counts=True)
            mass = self.idf[t] * n
            order = np.argsort(self.idf[t], kind="stable")
            spared = order[np.cumsum(mass[order]) <= SPARE * mass.sum()]
            left = np.ones(len(t), dtype=bool)
            left[spared] = False
            self.rare.append(t[left])
            self.mass.append(mass[left])
            self.need[i] = (1.0 if len(w) < SHORT else IDF_SHARE) * mass.sum() - mass[spared].sum() - 1e-6
        term = np.concatenate([*self.rare, np.empty(0, int)])
        order = np.argsort(term, kind="stable")
        self.post_begin = np.searchsorted(term[order], np.arange(len(self.vocabulary) + 1))
        self.post_item = np.repeat(np.arange(len(self.rare)), [len(t) for t in self.rare])[order]
        self.post_mass = np.concatenate([*self.mass, np.empty(0)])[order]

    def matrix(self) -> np.ndarray:
        """TF-IDF rows of the items, of unit length."""
        a = np.zeros((len(self.words), len(self.vocabulary)), dtype=np.float32)
        for i, w in enumerate(self.words):
            np.add.at(a[i], self.terms(w), 1.0)
        a *= self.weight
        return a / np.maximum(np.linalg.norm(a, axis=1, keepdims=True), 1e-12)

    def start(self, rank: int) -> np.ndarray:
        """The random test matrix of the sketch; the same for the same vocabulary."""
        return np.random.default_rng(7).standard_normal((len(self.vocabulary), rank)).astype(np.float32)

    def finish(self, sketch: np.ndarray, mass: float) -> None:
        """Singular values and vectors from the corpus's share of AᵀAΩ and the items' rows, weighted by the corpus's mass."""
        a, omega = self.matrix(), self.start(sketch.shape[1])
        y = (sketch + (1.0 + mass) * (a.T @ (a @ omega))).astype(np.float64)
        self.singular, vectors = singular(y, omega.astype(np.float64), max(sketch.shape[1] - OVERSAMPLED, (sketch.shape[1] + 1) // 2))
        self.basis = (self.weight[:, None] * vectors).astype(np.float32)
        z = (a / np.maximum(self.weight, 1e-12)) @ self.basis
        self.latent = (z / np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-12)).astype(np.float32)


class Passages:
    """The passages of some texts: which half-passages their words are in, and sums over them."""

    def __init__(self, texts: list[bytes], items: Items):
        self.word, self.count = words_of(texts, letters_only=True)
        self.doc_end = np.cumsum(self.count)
        halves = -(-self.count // STRIDE)
        self.passages = np.maximum(halves - 1, np.minimum(halves, 1))  # the last passage may be shorter
        self.half_end, self.passage_end = np.cumsum(halves), np.cumsum(self.passages)
        term = items.terms(self.word)
        self.at = np.flatnonzero(term >= 0)
        self.term = term[self.at]
        self.doc = np.searchsorted(self.doc_end, self.at, side="right")
        inner = (self.at - (self.doc_end - self.count)[self.doc]) // STRIDE
        self.half = (self.half_end - halves)[self.doc] + inner
        base, last = (self.passage_end - self.passages)[self.doc], self.passages[self.doc] - 1
        self.first = base + np.maximum(inner - 1, 0)  # the passages that have a word, one or two
        self.second = base + np.minimum(inner, last)

    def only(self, weight: np.ndarray) -> None:
        keep = weight[self.term] > 0
        self.at, self.term, self.first, self.second = self.at[keep], self.term[keep], self.first[keep], self.second[keep]

    def reached(self, items: Items) -> dict[tuple[int, int], np.ndarray]:
        """(text, item) -> passages of the text around which enough of the item's rare terms are: all that verify() can accept.
        Of all the terms, so before only()."""
        sel = np.flatnonzero(np.diff(items.post_begin)[self.term])
        doc, term, at = self.doc[sel], self.term[sel], self.at[sel]
        size, many = len(items.vocabulary), len(items.words)
        pairs = np.unique(doc * size + term)
        t = pairs % size
        n = items.post_begin[t + 1] - items.post_begin[t]
        row = np.repeat(items.post_begin[t] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        keys, of = np.unique(np.repeat(pairs // size, n) * many + items.post_item[row], return_inverse=True)
        found = keys[np.bincount(of, weights=items.post_mass[row], minlength=len(keys)) >= items.need[keys % many]]
        out = {}
        for d, i in zip((found // many).tolist(), (found % many).tolist(), strict=True):
            lo, hi = np.searchsorted(doc, [d, d + 1])
            k = np.minimum(np.searchsorted(items.rare[i], term[lo:hi]), len(items.rare[i]) - 1)
            same = items.rare[i][k] == term[lo:hi]
            pos = at[lo:hi][same] - int(self.doc_end[d] - self.count[d])
            mass = np.concatenate(([0.0], np.cumsum(items.mass[i][k[same]])))
            start = STRIDE * np.arange(int(self.passages[d]))
            around = mass[np.searchsorted(pos, start + PASSAGE + len(items.words[i]))] - mass[np.searchsorted(pos, start - len(items.words[i]))]
            passages = np.flatnonzero(around >= items.need[i] - 1e-6 * len(mass))
            if len(passages):
                out[d, i] = passages
        return out

    def sums(self, rows: np.ndarray, least: int = 1) -> tuple[np.ndarray, np.ndarray]:
        """(passages with at least ``least`` terms, their sums of rows[term])."""
        two = self.first != self.second
        passage = np.concatenate((self.first, self.second[two]))
        term = np.concatenate((self.term, self.term[two]))
        if not len(passage):
            return passage, np.empty((0, rows.shape[1]), rows.dtype)
        order = np.argsort(passage, kind="stable")
        if least > 1:
            order = order[np.bincount(passage)[passage[order]] >= least]
            if not len(order):
                return passage[:0], np.empty((0, rows.shape[1]), rows.dtype)
        passage = passage[order]
        begin = np.flatnonzero(np.diff(passage, prepend=-1))
        return passage[begin], np.add.reduceat(rows[term[order]], begin, axis=0)


def _frequencies(shared):
    def run(batches):
        items, total = shared.value, 0
        frequency = np.zeros(len(items.vocabulary), dtype=np.int64)
        for batch in batches:
            texts = text_bytes(batch.column("text"))
            with np.errstate(over="ignore"):
                for lo, hi in slices(texts):
                    p = Passages(texts[lo:hi], items)
                    total += int(p.passages.sum())
                    size = len(frequency)
                    pairs = np.unique(np.concatenate((p.first * size + p.term, p.second * size + p.term)))
                    frequency += np.bincount(pairs % size, minlength=size)
        rows = np.flatnonzero(frequency)
        yield pa.RecordBatch.from_arrays([pa.array([-1, *rows.tolist()], pa.int32()), pa.array([total, *frequency[rows].tolist()], pa.int64())], names=["term", "n"])

    return run


def _sketches(shared, rank: int):
    def run(batches):
        items = shared.value
        omega = items.weight[:, None] * items.start(rank)
        out, mass = np.zeros((len(items.vocabulary), rank), dtype=np.float32), 0.0
        for batch in batches:
            texts = text_bytes(batch.column("text"))
            with np.errstate(over="ignore"):
                for lo, hi in slices(texts):
                    p = Passages(texts[lo:hi], items)
                    p.only(items.weight)
                    if not len(p.term):
                        continue
                    passage, y = p.sums(omega)
                    full = np.zeros(int(p.passages.sum()), dtype=np.int64)
                    full[passage] = np.arange(len(passage))
                    two = p.first != p.second
                    term = np.concatenate((p.term, p.term[two]))
                    row = full[np.concatenate((p.first, p.second[two]))]
                    order = np.argsort(term, kind="stable")
                    begin = np.flatnonzero(np.diff(term[order], prepend=-1))
                    out[term[order][begin]] += np.add.reduceat(y[row[order]], begin, axis=0)
                    mass += float((items.weight[p.term] ** 2).sum())
        out *= items.weight[:, None]
        blocks = [(b, out[b * BLOCK : (b + 1) * BLOCK].tobytes(), mass if b == 0 else 0.0) for b in range(-(-len(out) // BLOCK)) if b == 0 or out[b * BLOCK : (b + 1) * BLOCK].any()]
        yield pa.RecordBatch.from_arrays([pa.array([b for b, _, _ in blocks], pa.int32()), pa.array([x for _, x, _ in blocks], pa.binary()), pa.array([m for _, _, m in blocks], pa.float64())], names=["block", "sketch", "mass"])

    return run


def _add(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
    """Sum of some sketches of one block of terms."""
    total = 0.0
    for x in table.column("sketch"):
        total = total + np.frombuffer(x.as_buffer(), dtype=np.float32).astype(np.float64)
    mass = sum(table.column("mass").to_pylist())
    return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), "sketch": pa.array([total.astype(np.float32).tobytes()], pa.binary()), "mass": pa.array([mass], pa.float64())})


def fit(docs: DataFrame, rows: list[tuple[int, str]], rank: int = RANK) -> Items:
    """Frequencies and sketch over all passages of all documents."""
    sc = docs.sparkSession.sparkContext
    items = Items(rows)
    if not items.ids:
        return items
    texts = docs.select("text").filter("text is not null")
    counts = texts.mapInArrow(_frequencies(sc.broadcast(items)), "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).collect()
    frequency, passages = np.zeros(len(items.vocabulary), dtype=np.int64), 0
    for r in counts:
        if r.term < 0:
            passages = r.n
        else:
            frequency[r.term] = r.n
    items.weigh(frequency, passages)
    rank = min(rank, len(items.ids) + 32, len(items.vocabulary))
    shape = "block int, sketch binary, mass double"
    # Blocks are first summed in up to 64 parts each, then over those, so that no task reads a block of every task before.
    part = texts.mapInArrow(_sketches(sc.broadcast(items), rank), shape).withColumn("part", F.pmod(F.spark_partition_id(), F.lit(64)))
    once = part.groupBy("block", "part").applyInArrow(_add, shape)
    sketch, mass = np.zeros((len(items.vocabulary), rank), dtype=np.float32), 0.0
    for r in once.groupBy("block").applyInArrow(_add, shape).collect():
        x = np.frombuffer(r.sketch, dtype=np.float32).reshape(-1, rank)
        sketch[r.block * BLOCK : r.block * BLOCK + len(x)] = x
        mass += r.mass
    items.finish(sketch, mass)
    return items


def lcs(item: np.ndarray, words: np.ndarray) -> int:
    """Length of the longest common subsequence, one big-integer step for each word."""
    masks: dict[int, int] = {}
    for i, w in enumerate(item.tolist()):
        masks[w] = masks.get(w, 0) | 1 << i
    full = (1 << len(item)) - 1
    v = full
    for w in words.tolist():
        m = masks.get(w)
        if m:
            u = v & m
            v = ((v + u) | (v - u)) & full
    return len(item) - v.bit_count()


def verify(item: np.ndarray, answer: np.ndarray, words: np.ndarray, idf: np.ndarray | None = None) -> float:
    """Share of the item that is a common subsequence with a passage; 0 if it is no leak. idf: of the item's words; those
    of the passage must carry enough of it, so that common words alone are no leak."""
    if len(item) < SHORT:
        return float(any((words[i : i + len(item)] == item).all() for i in range(len(words) - len(item) + 1)))
    if idf is not None and idf[np.isin(item, words)].sum() < IDF_SHARE * idf.sum():
        return 0.0
    share = lcs(item, words) / len(item)
    if share < LCS_SHARE or (len(answer) and np.isin(answer, words).mean() < ANSWER_SHARE):
        return 0.0
    return share


def _judged(shared, rest: list[str]):
    def run(batches):
        items = shared.value
        for batch in batches:
            texts = text_bytes(batch.column("text"))
            best: list[tuple[float, int | None]] = [(0.0, None)] * len(texts)
            with np.errstate(over="ignore"):
                for lo, hi in slices(texts):
                    p = Passages(texts[lo:hi], items)
                    reached = p.reached(items)
                    pairs = {(d, int(j), i) for (d, i), passages in reached.items() for j in passages}
                    p.only(items.weight)
                    passage, z = p.sums(items.basis, LEAST_TERMS)
                    z /= np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-12)
                    for s in range(0, len(z), 8192):
                        row, item = np.nonzero(z[s : s + 8192] @ items.latent.T >= COSINE)
                        doc = np.searchsorted(p.passage_end, passage[row + s], side="right")
                        inner = passage[row + s] - (p.passage_end - p.passages)[doc]
                        # Texts without enough of an item's words fail its check in any passage.
                        pairs.update((d, j, i) for d, j, i in zip(doc.tolist(), inner.tolist(), item.tolist(), strict=True) if (d, i) in reached)
                    for d, j, i in sorted(pairs):
                        begin = int(p.doc_end[d] - p.count[d])
                        at, n = begin + STRIDE * j, len(items.words[i])
                        share = verify(items.words[i], items.answers[i], p.word[max(begin, at - n) : min(int(p.doc_end[d]), at + PASSAGE + n)], items.idf[items.terms(items.words[i])])
                        if share > 0 and (-share, items.ids[i]) < (-best[lo + d][0], best[lo + d][1] if best[lo + d][1] is not None else float("inf")):
                            best[lo + d] = (share, items.ids[i])
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in rest), pa.array([i is not None for _, i in best], pa.bool_()), pa.array([i for _, i in best], pa.int64()), pa.array([s for s, _ in best], pa.float64())],
                names=[*rest, "contaminated", "item_id", "share"],
            )

    return run


def contamination(spark: SparkSession, docs: DataFrame, benchmark: DataFrame, fit_on: DataFrame | None = None) -> DataFrame:
    """``docs`` with contaminated, item_id (of the largest share, then smallest id) and share."""
    rest = [c for c in docs.columns if c not in ("contaminated", "item_id", "share")]
    docs = docs.select(*rest)
    schema = StructType([*docs.schema.fields, StructField("contaminated", BooleanType()), StructField("item_id", LongType()), StructField("share", DoubleType())])
    items = benchmark.filter("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), "text")
    rounds, out = max(1, -(-items.count() // ROUND_ITEMS)), docs.withColumns({"contaminated": F.lit(False), "item_id": F.lit(None).cast("long"), "share": F.lit(0.0)})
    for r in range(rounds):
        rows = [(x.item_id, x.text) for x in items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(rounds)) == r).orderBy("item_id", "text").collect()]
        fitted = fit(docs if fit_on is None else fit_on, rows)
        if not fitted.ids:
            continue
        old = [f"{c} so far {len(rest)}" for c in ("c", "i", "s")]  # names that no table has
        now = docs if r == 0 else out.withColumnsRenamed(dict(zip(("contaminated", "item_id", "share"), old, strict=True)))
        c, i, s = (F.col(f"`{x}`") for x in old)
        shape = schema if r == 0 else StructType([*now.schema.fields, *schema.fields[-3:]])
        out = now.mapInArrow(_judged(spark.sparkContext.broadcast(fitted), now.columns), shape)
        if r:
            better = F.col("contaminated") & (~c | (F.col("share") > s) | ((F.col("share") == s) & (F.col("item_id") < i)))
            out = out.select(*rest, (F.col("contaminated") | c).alias("contaminated"), F.when(better, F.col("item_id")).otherwise(i).alias("item_id"), F.when(better, F.col("share")).otherwise(s).alias("share"))
    return out
