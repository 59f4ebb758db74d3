"""The pipeline's stages, each against a brute-force version on its own input, and on odd rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from anonspark.llm import decontamination, queries, sentence_pieces
from anonspark.llm.common import words_of
from tests.llm.test_operators import brute_components, brute_lines, brute_path

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    """Of each stage its input and its result, on the small tables with some rows added."""
    folder = tmp_path_factory.mktemp("pipeline")
    odd = [(None, "same words in two rows of no id at all", None, None, None), (None, "same words in two rows of no id at all", None, None, None), (900_001, "", "en", "x", 0), (900_002, None, None, None, None), (900_003, "x" * 100_000, "en", "x", 1)]
    odd += [(900_010 + i % 2, "a pair of rows that repeat an identifier and their text", "en", "x", 9) for i in range(4)]
    docs, out = spark.read.parquet(f"{sf}/documents.parquet").unionByName(spark.createDataFrame(odd, COLUMNS)).withColumn("row", F.lit("a name that a stage uses")), {}
    for name, stage in corpus_pipeline.STAGES:
        done = stage(spark, docs, sf)
        done.write.parquet(f"{folder}/{name}")
        out[name] = [r.asDict() for r in docs.collect()], [r.asDict() for r in spark.read.parquet(f"{folder}/{name}").collect()]
        assert name == "sentence_pieces" or done.columns == [c.split()[0] for c in COLUMNS.split(", ")]
        docs = spark.read.parquet(f"{folder}/{name}")
    return out


def test_toxic_documents_go(stages, spark, sf):
    before, after = stages["toxicity"]
    toxic = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").filter("toxic = 1").collect()}
    left = {r["doc_id"] for r in after}
    # There are nine confirmed texts to learn from.
    assert len(toxic & left) < 0.3 * len(toxic) and len(after) > 0.85 * (len(before) - len(toxic)) and {r["text"] for r in after} <= {r["text"] for r in before}


def test_lines_go(stages):
    before, after = stages["line_dedup"]
    known = [(r["doc_id"], r["text"]) for r in before if r["doc_id"] is not None and r["text"] is not None and r["doc_id"] < 900_000]
    left = {r["doc_id"]: r["text"] for r in after if r["doc_id"] is not None}
    for i, text in brute_lines(known).items():
        old = dict(known)[i]
        assert left.get(i) == (text if text == old or text.strip() else None)
    assert all(r["n_chars"] == len(r["text"]) for r in after if r["text"] is not None) and 900_002 in left


def test_one_of_each_class_stays(stages):
    before, after = stages["near_dup"]
    rows = [(i, r["text"]) for i, r in enumerate(before)]
    classes = {}
    for i, (_, root) in brute_components(rows).items():
        classes.setdefault(root, []).append(before[i])
    rank = lambda r: (r["doc_id"] is None, r["doc_id"] or 0)
    want = sorted((min(map(rank, rows)) for rows in classes.values()))
    assert sorted(map(rank, after)) == want
    assert sum(r["text"] == "same words in two rows of no id at all" for r in after) == 1


def test_all_pairs_find_no_other_leak(stages, spark, sf):
    before, after = stages["decontamination"]
    rows = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").orderBy("item_id").collect()]
    items = decontamination.fit(spark.createDataFrame([(r["text"],) for r in before], "text string"), rows)
    size, step, kept = decontamination.PASSAGE, decontamination.STRIDE, []
    idf = [items.idf[items.terms(w)] for w in items.words]
    for r in before:
        with np.errstate(over="ignore"):
            word = words_of([(r["text"] or "").encode()], letters_only=True)[0]
        leak = False
        for begin in range(0, max(1, len(word) - size + step), step):
            for w, a, v in zip(items.words, items.answers, idf, strict=True):
                near = word[max(0, begin - len(w)) : begin + size + len(w)]
                leak = leak or decontamination.verify(w, a, near, v) > 0
        if not leak:
            kept.append(r["text"])
    key = lambda t: (t is None, t or "")
    assert sorted(kept, key=key) == sorted((r["text"] for r in after), key=key)


def test_ids_give_the_text_back(stages):
    before, after = stages["sentence_pieces"]
    pieces = sentence_pieces.Pieces(queries.tokenizer_file("piece_bpe_32k.model"))
    found = sorted(((r["doc_id"], None if r["ids"] is None else pieces.decode(r["ids"])) for r in after), key=repr)
    assert found == sorted(((r["doc_id"], r["text"]) for r in before), key=repr)
    short = {r["doc_id"]: r["text"] for r in before if r["text"] and len(r["text"]) < 600}
    for r in after:
        assert r["n_pieces"] == len(r["ids"] or [])
        if r["doc_id"] in short:
            assert r["ids"] == [x for u in sentence_pieces.units(short[r["doc_id"]]) for x in pieces.ids(brute_path(pieces, u))]


def test_no_documents(spark, sf):
    docs = spark.createDataFrame([], COLUMNS)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, sf).count() == 0, name
