"""Language identification by segmentation-marginalised unigrams.

Each language has a probability for every piece of a fixed public vocabulary. A word's probability is the sum over all
its segmentations into pieces (forward algorithm); a text's is the product over its words. The piece probabilities are
fitted by expectation-maximisation on a bounded sample; scoring reads every whole text.

Defined results: null text or text without a letter is ``und`` with score 0; ties go to the smaller language name;
without any labelled text everything is ``und``; rows are returned one for one, whatever ids or extra columns they have.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from anonspark.llm.common import id_mod

#: The fit uses at most so many labelled texts of a language (those of the smallest hash of the id), and languages.
SAMPLE_DOCS, MAX_LANGUAGES = 250, 256
EM_ROUNDS = 2
#: Probability of a character that no piece covers, and of a piece unseen in a language.
UNKNOWN, SMOOTH = 1e-9, 1e-8
#: Words that one worker remembers at most; then it starts afresh, which changes no result.
CACHE_WORDS = 400_000
MARK = "▁"
#: Texts scored together; longer words than MAX_CHARS are scored one by one.
SLICE_TEXTS, MAX_CHARS = 1_000, 64
_STEP, BITS = np.uint64(0x9E3779B97F4A7C15), 20


def vocabulary(path: str) -> frozenset[str]:
    """The pieces of a SentencePiece model that may be part of a word."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    return frozenset(model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i)))


def _edges(word: str, pieces, longest: int) -> list[tuple[int, int, str | None]]:
    """(start, end, piece) by ascending end; None for a character that is no piece."""
    out = []
    for end in range(1, len(word) + 1):
        for start in range(max(0, end - longest), end):
            s = word[start:end]
            if s in pieces:
                out.append((start, end, s))
            elif end - start == 1:
                out.append((start, end, None))
    return out


def fit(words: dict[str, Counter], pieces: frozenset[str], rounds: int = EM_ROUNDS) -> dict[str, dict[str, float]]:
    """Piece probabilities of each language from its word counts: expected counts over all segmentations."""
    longest = max(map(len, pieces))
    out = {}
    for lang, counts in words.items():
        lattice = [(MARK + w, n, _edges(MARK + w, pieces, longest)) for w, n in counts.items() if len(w) <= 64]
        prob: dict[str, float] = defaultdict(float)
        for _, n, edges in lattice:
            for s, e, p in edges:
                if p:
                    prob[p] += n * (e - s)
        for _ in range(rounds):
            total = sum(prob.values()) or 1.0
            prob = {p: x / total for p, x in prob.items()}
            expected: dict[str, float] = defaultdict(float)
            for w, n, edges in lattice:
                fore, back = [0.0] * (len(w) + 1), [0.0] * (len(w) + 1)
                fore[0] = back[-1] = 1.0
                for s, e, p in edges:
                    fore[e] += fore[s] * (prob[p] if p else UNKNOWN)
                for s, e, p in reversed(edges):
                    back[s] += back[e] * (prob[p] if p else UNKNOWN)
                if fore[-1] > 0:
                    for s, e, p in edges:
                        if p:
                            expected[p] += n * fore[s] * prob[p] * back[e] / fore[-1]
            prob = expected
        total = sum(prob.values()) or 1.0
        out[lang] = {p: x / total for p, x in prob.items()}
    return out


def _hash(piece: str) -> np.uint64:
    """Of a piece's code points, as it rolls over a word."""
    h = 0
    for ch in piece:
        h = (h + ord(ch) + 1) * int(_STEP) % (1 << 64)
    return np.uint64(h ^ (h >> 29))


class Model:
    """Scores words under every language at once."""

    def __init__(self, probabilities: dict[str, dict[str, float]]):
        self.langs = sorted(probabilities)
        known = set().union(*probabilities.values()) if probabilities else set()
        self.table = {p: tuple(probabilities[lang].get(p, 0.0) + SMOOTH for lang in self.langs) for p in known}
        self.longest = max(map(len, known), default=1)

    def word(self, text: str) -> tuple[float, ...]:
        """Log probability of one word by language, over all segmentations."""
        table, n, size, longest = self.table, len(text), len(self.langs), self.longest
        which, none, zero = range(size), (UNKNOWN,) * size, [0.0] * size
        window, shift = [[1.0] * size], 0.0  # forward values of the last positions only
        for end in range(1, n + 1):
            now = zero[:]
            first = end - len(window)
            for start in range(first, end):
                p = table.get(text[start:end])
                if p is None:
                    if end - start > 1:
                        continue
                    p = none
                past = window[start - first]
                for i in which:
                    now[i] += past[i] * p[i]
            window.append(now)
            if len(window) > longest:
                del window[0]
            if max(now) < 1e-100:
                scale = 1.0 / max(max(x) for x in window)
                shift -= math.log(scale)
                window = [[v * scale for v in x] for x in window]
        return tuple(math.log(v) + shift if v > 0 else -1e4 * n for v in window[-1])

    def _tables(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Sorted hashes of the pieces, their probabilities by language, and which top hash bits any piece has."""
        names = list(self.table)
        hashes = np.array([_hash(p) for p in names], dtype=np.uint64)
        order = np.argsort(hashes)
        seen = np.zeros(1 << BITS, dtype=bool)
        seen[(hashes >> np.uint64(64 - BITS)).astype(np.int64)] = True
        return hashes[order], np.array([self.table[p] for p in names], dtype=float).reshape(len(names), len(self.langs))[order], seen

    def words(self, texts: list[str]) -> np.ndarray:
        """:meth:`word` of many words at once: words of the same length share each step of the forward algorithm."""
        out = np.zeros((len(texts), len(self.langs)))
        if not hasattr(self, "_lookup"):
            self._lookup = self._tables()
        hashes, prob, seen = self._lookup
        by_length: dict[int, list[int]] = defaultdict(list)
        for i, t in enumerate(texts):
            by_length[len(t)].append(i)
        for size, rows in by_length.items():
            if size > MAX_CHARS:
                for i in rows:
                    out[i] = self.word(texts[i])
                continue
            c = np.frombuffer("".join(texts[i] for i in rows).encode("utf-32-le"), dtype=np.uint32).reshape(len(rows), size).astype(np.uint64)
            fore = [np.ones((len(rows), len(self.langs)))]
            rolled: list[np.ndarray] = []
            shift = np.zeros(len(rows))
            for end in range(1, size + 1):
                now = np.zeros((len(rows), len(self.langs)))
                rolled.append(np.zeros(len(rows), dtype=np.uint64))
                for start in range(max(0, end - self.longest), end):
                    rolled[start] = (rolled[start] + c[:, end - 1] + np.uint64(1)) * _STEP
                    h = rolled[start] ^ (rolled[start] >> np.uint64(29))
                    at = np.flatnonzero(seen[(h >> np.uint64(64 - BITS)).astype(np.int64)])
                    k = np.searchsorted(hashes, h[at])
                    k[k == len(hashes)] = 0
                    same = hashes[k] == h[at] if len(hashes) else np.zeros(0, dtype=bool)
                    hit = at[same]
                    now[hit] += fore[start][hit] * prob[k[same]]
                    if end - start == 1:
                        none = np.ones(len(rows), dtype=bool)
                        none[hit] = False
                        now[none] += fore[start][none] * UNKNOWN
                fore.append(now)
                low = np.flatnonzero(now.max(1) < 1e-100)
                if len(low):
                    for j in range(max(0, end + 1 - self.longest), end + 1):
                        fore[j][low] *= 1e100
                    shift[low] -= 100 * math.log(10)
            with np.errstate(divide="ignore"):
                out[rows] = np.log(fore[-1]) + shift[:, None]
        return np.maximum(out, -1e300)

    def texts(self, texts: list[str | None], cache: dict) -> list[tuple[str, float]]:
        """(language, its posterior probability under equal priors) of each text."""
        fine = [bool(self.langs) and t is not None and any(c.isalpha() for c in t) for t in texts]
        split = [t.split() if f else () for t, f in zip(texts, fine, strict=True)]
        known = cache.setdefault("known", {})
        if len(known) > CACHE_WORDS:
            known.clear()
            cache.pop("rows")
        new = list({w for ws in split for w in ws if w not in known})
        rows = self.words([MARK + w for w in new])
        cache["rows"] = np.concatenate((cache["rows"], rows)) if "rows" in cache else rows
        base = len(known)
        known.update(zip(new, range(base, base + len(new)), strict=True))
        out = []
        for ws, f in zip(split, fine, strict=True):
            if not f:
                out.append(("und", 0.0))
                continue
            total = cache["rows"][np.fromiter(map(known.__getitem__, ws), dtype=np.int64, count=len(ws))].sum(0)
            best = int(total.argmax())
            out.append((self.langs[best], float(1.0 / np.exp(np.maximum(total - total[best], -700.0)).sum())))
        return out


def train(docs: DataFrame, vocabulary_path: str, per_language: int = SAMPLE_DOCS) -> Model:
    """Fit on labelled texts, at most ``per_language`` each, chosen by hash so that the choice doesn't depend on layout."""
    labelled = docs.filter("lang is not null and text is not null").select("lang", "text", F.xxhash64(F.col("doc_id").cast("string")).alias("order"), F.xxhash64("text").alias("tie"))
    sizes = {r.lang: r.n for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).limit(MAX_LANGUAGES + 1).collect()}
    if len(sizes) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    words: dict[str, Counter] = {}
    picked = None
    for lang, n in sorted(sizes.items()):
        part = labelled.filter(F.col("lang") == lang)
        if n > 4 * per_language:  # few texts are left before any sort; those of the smallest hashes are among them
            part = part.filter(F.col("order") < int(-(1 << 63) + 2 * per_language / n * (1 << 64)))
        part = part.orderBy("order", "tie").limit(per_language).select("lang", "text")
        picked = part if picked is None else picked.unionAll(part)
    for row in picked.collect() if sizes else []:
        words.setdefault(row.lang, Counter()).update(row.text.split())
    return Model(fit(words, vocabulary(vocabulary_path)))


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, lang_pred, score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        model = shared.value
        cache: dict = {}
        for batch in batches:
            texts, out = batch.column("text").to_pylist(), []
            with np.errstate(over="ignore"):
                for k in range(0, len(texts), SLICE_TEXTS):
                    out += model.texts(texts[k : k + SLICE_TEXTS], cache)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([x[0] for x in out], pa.string()), pa.array([x[1] for x in out], pa.float64())], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, lang_pred string, score double")


def language_id(spark: SparkSession, docs: DataFrame, vocabulary_path: str) -> DataFrame:
    """Fit on documents outside the held-out fourth, then predict every document."""
    model = train(docs.filter(id_mod("doc_id", 4) != 2), vocabulary_path)
    found = identify(docs, model)
    return found.select("doc_id", F.coalesce(id_mod("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")
