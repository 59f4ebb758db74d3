"""Each operator against a brute-force version, an exact round trip or held-out accuracy; nulls, ties and empty tables."""

import json
import re
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from anonspark.llm import common, decontamination, language, line_dedup, near_dup, queries, sentence_pieces, token_store, tool_calls, top_k, toxicity, url_filter
from tests.oracle import compare

DOCS = "doc_id long, text string, lang string, source string, n_chars long, bands string, score string"


def docs_of(spark, texts):
    """Extra columns have names that operators use themselves."""
    return spark.createDataFrame([(i, t, None, None, None, "x", None) for i, t in texts], DOCS)


def prose(rng, n):
    return " ".join(rng.choice(["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "iota", "kappa"], n))


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} - {()}


def brute_components(texts):
    sets = {i: shingles(t) for i, t in texts}
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                up[y] = x
    return {i: (len(sets[i]), root(i)) for i in ids}


def test_near_duplicates(spark):
    rng = np.random.default_rng(2)
    texts = [(0, None), (1, ""), (2, " \t\n"), (3, "One two"), (4, "ONE  two"), (5, "one two three"), (6, "É a b c d e"), (7, "é a b c d e"), (8, "x" * 200_000)]
    for base in range(12):
        words = [f"w{rng.integers(10**6)}" for _ in range(rng.integers(20, 90))]
        for copy in range(8):
            own = [w if rng.random() > 0.008 * copy * (base % 4 + 1) else f"n{rng.integers(10**6)}" for w in words]
            texts.append((100 + base * 10 + copy, " ".join(own)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dup.near_duplicates(spark, docs_of(spark, texts)).collect()}
    assert got == brute_components(texts)
    assert near_dup.near_duplicates(spark, docs_of(spark, [])).count() == 0
    lone = near_dup.near_duplicates(spark, docs_of(spark, [(None, "a b c d e f"), (5, "a b c d e f")])).collect()
    assert len(lone) == 2


def test_repeated_id_keeps_the_links_of_each_text(spark):
    rng = np.random.default_rng(12)
    phrase = lambda n: " ".join(f"w{x}" for x in rng.integers(10**9, size=n))
    texts = []
    for f in range(6):
        core, at = phrase(90), 1000 * f
        texts += [(at + i, f"{core} {phrase(30)}") for i in range(60)]  # in their buckets, but linked with none
        texts += [(at + 100, phrase(93 + i)) for i in range(8)]  # other texts of the same id
        texts += [(at + 100, f"{core} {phrase(7)}"), (at + 101, f"{core} {phrase(7)}")]
    got = {r.doc_id: r.component_id for r in near_dup.near_duplicates(spark, docs_of(spark, texts)).collect()}
    assert {i: c for i, c in got.items() if i != c} == {1000 * f + 101: 1000 * f + 100 for f in range(6)}


def test_parity_is_a_lower_bound():
    rng = np.random.default_rng(1)
    for _ in range(50):
        a = rng.integers(0, 2**63, 300).astype(np.uint64)
        b = np.concatenate((a[: rng.integers(300)], rng.integers(0, 2**63, rng.integers(1, 200)).astype(np.uint64)))
        with np.errstate(over="ignore"):
            x, y = near_dup.parity(np.unique(a)), near_dup.parity(np.unique(b))
        differ = sum(int(v).bit_count() for v in (x ^ y).view(np.uint64))
        assert differ <= len(np.setxor1d(a, b))


def test_signatures_estimate_similarity():
    rng = np.random.default_rng(4)
    pool = rng.integers(0, 2**63, 1500).astype(np.uint64)
    with np.errstate(over="ignore"):
        s = near_dup.signatures([np.unique(pool[:1000]), np.unique(pool[250:1250])])
    assert abs((s[0] == s[1]).mean() - 0.6) < 0.1


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_equals_sql(spark, sf, name):
    compare(spark, sf, name, queries.queries()[name], queries.oracle_sql()[name])


def test_language(spark):
    sf = "/root/testdata/sf0.01"
    path = queries.tokenizer_file("piece_bpe_32k.model")
    d = spark.read.parquet(f"{sf}/documents.parquet")
    r = language.language_id(spark, d, path).join(d.select("doc_id", "lang"), "doc_id").filter("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert r > 0.97
    m = language.Model({"a": {"▁x": 0.5, "x": 0.2, "▁": 0.1, "xy": 0.1}, "b": {"▁": 0.1, "y": 0.6, "x": 0.1}})

    def brute(word, lang):
        table = {p: v[m.langs.index(lang)] for p, v in m.table.items()}
        if not word:
            return 1.0
        return sum((table[word[:n]] if word[:n] in table else language.UNKNOWN if n == 1 else 0.0) * brute(word[n:], lang) for n in range(1, len(word) + 1))

    for w in ("▁xy", "▁xxyx", "▁q"):
        for k, lang in enumerate(m.langs):
            assert np.isclose(m.word(w)[k], np.log(brute(w, lang)))
    assert np.isfinite(m.word("▁" + "xq" * 3000)).all()
    odd = language.identify(docs_of(spark, [(1, None), (2, ""), (3, "12 +"), (None, "xy")]), m).collect()
    assert [r.lang_pred for r in odd][:3] == ["und"] * 3 and odd[0].score == 0 and len(odd) == 4
    assert language.identify(docs_of(spark, [(1, "x")]), language.Model({})).first().lang_pred == "und"


def test_urls(spark):
    urls = ["http://A.Example.COM/en/1?x=1", "https://www.example.com/en/", "https://m.www.example.com/en/x#t", "http://x.net/es/1", "http://net/fr/", "http://notnet/fr/", "no scheme", None, "a://h?q", "http://example.com/de/", "", "x://y.net/es"]
    pages = spark.createDataFrame([(i, u, "x") for i, u in enumerate(urls)], "page_id long, url string, host string")
    got = {r.page_id: r for r in url_filter.judge(spark, pages).collect()}
    for i, u in enumerate(urls):
        rest = u.split("://", 1)[1] if u and "://" in u else ""
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = host.lower()
        fit = [(len(h + p), h + p, v) for h, p, v in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert (got[i].host, got[i].path) == (host, path)
        assert got[i].rule == (max(fit)[1] if fit else None)
        assert got[i].verdict == max(fit)[2] if fit else got[i].verdict in ("allow", "block")
    assert url_filter.judge(spark, pages.limit(0)).count() == 0
    rng = np.random.default_rng(0)
    x = rng.normal(size=(2000, 4))
    y = ((x[:, 0] > 0.3) ^ (x[:, 2] > 0)).astype(float)
    model = url_filter.Boosted().fit(x[:1500], y[:1500])
    assert ((model.predict(x[1500:]) > 0.5) == y[1500:]).mean() > 0.93


def brute_tree(tree, row, node=0):
    feature, cut, value = tree
    return value[node] if feature[node] < 0 else brute_tree(tree, row, 2 * node + (2 if row[feature[node]] > cut[node] else 1))


def test_trees_by_hand():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 3)).round(1)
    y = (x[:, 0] + x[:, 1] ** 2 > 1).astype(float)
    model = url_filter.Boosted().fit(x, y)
    for row, p in zip(x[:60], model.predict(x[:60]), strict=True):
        binned = [sum(e < v for e in edges) for edges, v in zip(model.edges, row, strict=True)]
        assert abs(p - 1 / (1 + np.exp(-(model.base + sum(brute_tree(t, binned) for t in model.trees))))) < 1e-12


def test_url_verdicts_on_hosts_not_seen(spark):
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet")
    rule, verdict = url_filter.fitting_rule()
    known = url_filter.split_url(pages).withColumns({"rule": rule, "ruled": verdict}).filter("ruled is not null").collect()
    rows = [(r.url, r.host, r.path, float(r.ruled == "block")) for r in known]
    held = [r for r in rows if url_filter.hash_of(f"test {r[1]}") % 4 == 0]
    model = url_filter.fit([r for r in rows if url_filter.hash_of(f"test {r[1]}") % 4])
    y = np.array([r[3] for r in held])
    right = ((model.scores(*zip(*[r[:3] for r in held], strict=True)) >= model.threshold) == y).mean()
    assert right > max(y.mean(), 1 - y.mean()) + 0.1
    judged = {r.verdict: r.n for r in url_filter.judge(spark, pages).filter("rule is null").groupBy("verdict").agg(F.count("*").alias("n")).collect()}
    assert min(judged.get("allow", 0), judged.get("block", 0)) > 0.05 * sum(judged.values())


def test_tool_calls(spark):
    text = lambda *calls: json.dumps({"tool_calls": [dict(zip(("id", "name", "arguments", "after"), c, strict=False)) for c in calls]})
    rows = [
        (1, 0, "user", "hello"), (1, 1, "assistant", text(("c", "add", {"b": 2, "a": 1}, ["b"]), ("b", "add", '{"a": "x"}', ["a"]), ("a", "none", {}))),
        (1, 2, "tool", json.dumps({"tool_call_id": "a", "content": {"z": 1, "é": [1]}})), (1, 3, "tool", json.dumps({"tool_call_id": "a", "content": "again"})),
        (1, 4, "tool", json.dumps({"tool_call_id": "q", "content": "x"})), (2, 0, "assistant", text(("p", "add", {"a": 1}, ["q"]), ("q", "add", {"a": 1, "k": 1}, ["p"]))),
        (3, 0, None, None), (None, 1, "assistant", text(("n", "add", {"a": 1}))), (4, 0, "assistant", "{broken"), (5, 1, "user", ""),
    ]
    m = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {(r.conv_id, r.call_id, r.turn): r for r in tool_calls.link(spark, *tool_calls.parsed(m), {"add": {"a": ("number", True), "b": ("integer", False)}}).collect()}
    assert len(got) == 8
    assert [got[1, c, 1].level for c in "abc"] == [0, 1, 2]
    assert got[1, "a", 1].status == "linked" and got[1, "a", 1].json == '{"arguments":{},"id":"a","name":"none","result":"{\\"z\\":1,\\"é\\":[1]}"}'
    assert got[1, "a", 1].problems == "unknown tool none" and got[1, "b", 1].problems == "a is no number" and got[1, "c", 1].valid
    assert got[1, "a", 3].status == "extra" and got[1, "q", 4].status == "orphan"
    assert got[2, "p", 0].status == "cycle" and got[2, "q", 0].problems == "k is unknown"
    assert got[None, "n", 1].status == "open"
    assert tool_calls.link(spark, *tool_calls.from_turns(m.limit(0)), tool_calls.REPLY_SCHEMAS).count() == 0


def test_repeated_results_and_null_turns(spark):
    rows = [(1, 0, "user", "q")] + [(1, 1, "assistant", "a")] * 3 + [(1, 1, "assistant", "b")] * 2 + [(1, None, "user", "x"), (1, None, "assistant", "y"), (None, 0, "user", "z")]
    rows += [(2, 5, "assistant", "lone")] * 2 + [(3, 0, "user", "q"), (3, 1, "assistant", None), (3, 1, "assistant", None)]
    m = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = tool_calls.link(spark, *tool_calls.from_turns(m), tool_calls.REPLY_SCHEMAS).collect()
    assert sorted((str(r.conv_id), str(r.turn), r.status, json.loads(r.json)["result"] or "") for r in got) == sorted(
        [("1", "0", "linked", "a"), *[("1", "1", "extra", "a")] * 2, *[("1", "1", "extra", "b")] * 2, ("1", "None", "open", ""), ("1", "None", "orphan", "y"), ("None", "0", "open", "")]
        + [("2", "5", "orphan", "lone")] * 2 + [("3", "0", "linked", ""), ("3", "1", "extra", "")]
    )


def test_calls_of_null_conversations_have_level_0(spark, tmp_path):
    rows = [(None, 0, "user", "n"), (None, 1, "assistant", "n"), (1, 0, "user", "q"), (1, 1, "assistant", "a")]
    m = pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.string(), pa.string()), strict=True)], ["conv_id", "turn", "role", "text"])
    pq.write_table(m, tmp_path / "conversations.parquet")
    compare(spark, str(tmp_path), "op4_tool_calls", queries.op4_tool_calls, queries.oracle_sql()["op4_tool_calls"])
    waiting = json.dumps({"tool_calls": [{"id": "b", "name": "t", "arguments": {}, "after": ["a"]}, {"id": "a", "name": "t", "arguments": {}, "after": ["b"]}]})
    n = spark.createDataFrame([(None, 0, "assistant", waiting), (1, 0, "assistant", waiting)], "conv_id long, turn long, role string, text string")
    found = {(r.conv_id, r.call_id): (r.level, r.status) for r in tool_calls.link(spark, *tool_calls.parsed(n), {"t": {}}).collect()}
    assert found == {(None, "a"): (0, "open"), (None, "b"): (0, "open"), (1, "a"): (None, "cycle"), (1, "b"): (None, "cycle")}


def brute_lines(texts):
    keyed = sorted(((i is None, i or 0), t) for i, t in texts if t is not None)
    seen, out = {}, {}
    for key, t in keyed:
        lines, gone = t.split("\n"), set()
        for at in range(len(lines) - 2):
            w = tuple(lines[at : at + 3])
            if w not in seen:
                seen[w] = (key, at)
            else:
                gone |= set(range(max(at, seen[w][1] + 3) if seen[w][0] == key else at, at + 3))
        out[key[1]] = "\n".join(x for i, x in enumerate(lines) if i not in gone)
    return out


def test_odd_json_is_no_failure(spark):
    deep = '{"tool_calls":' + "[" * 100_000 + "]" * 100_000 + "}"
    texts = ['{"tool_calls":5}', '{"tool_calls":[{"id":1,"name":{"a":1},"after":7,"arguments":null}]}', deep, '{"tool_calls":[{"id":"b","name":"t","arguments":"' + "[" * 100_000 + '"}]}', '{"tool_call_id":"\\ud800","content":NaN}', '{"tool_call_id":"\\ud800","content":"\\udfff"}', "{}", "[]"]
    m = spark.createDataFrame([(1, i, "x", t) for i, t in enumerate(texts)], "conv_id long, turn long, role string, text string")
    got = {r.call_id: r for r in tool_calls.link(spark, *tool_calls.parsed(m), {"t": {}}).collect()}
    assert set(got) == {"1", "b", "?"} and got["b"].problems == "arguments are not JSON" and got["?"].status == "orphan" and got["1"].problems == 'unknown tool {"a":1}'


def test_lines(spark):
    rng = np.random.default_rng(6)
    texts = [(i, "\n".join(rng.choice(list("abcd"), rng.integers(1, 14)))) for i in range(60)] + [(100, "a\na\na\na\na"), (101, ""), (102, "\n\n\n\n"), (103, "x\ny")]
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(docs_of(spark, [*texts, (104, None)])).collect()}
    want = brute_lines(texts)
    assert got.pop(104) is None and got == want
    assert line_dedup.dedup_lines(docs_of(spark, [])).count() == 0


def test_repeated_rows_and_clashing_names_in_line_dedup(spark):
    cols = "doc_id long, text string, lines string, row_key string, split string, doc string, n_lines string, number string"
    rows = [(5, "a\nb\nc\nd"), (5, "a\nb\nc\nd"), (7, "a\nb\nc\nd"), (9, "x\ny"), (9, "x\ny"), (None, "q\nr\ns"), (None, "q\nr\ns"), (11, None), (11, None)]
    d = spark.createDataFrame([(i, t, "l", "k", "s", "d", "n", "m") for i, t in rows], cols)
    got = line_dedup.dedup_lines(d)
    assert got.columns == ["doc_id", "text", "lines", "row_key", "split", "doc", "number", "n_lines", "n_removed"]
    found = sorted(((r.doc_id or 0, r.text or "", r.n_removed) for r in got.collect()))
    assert found == [(0, "", 3), (0, "q\nr\ns", 0), (5, "", 4), (5, "a\nb\nc\nd", 0), (7, "", 4), (9, "x\ny", 0), (9, "x\ny", 0), (11, "", 0), (11, "", 0)]
    assert {(r["lines"], r.row_key, r.doc) for r in got.collect()} == {("l", "k", "d")}


def test_toxicity(spark):
    sf = "/root/testdata/sf0.1"
    d, x = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    r = toxicity.toxicity(spark, d, x).join(x, "doc_id").filter("held_out").agg(F.avg((F.col("toxic") == F.col("predicted")).cast("int"))).first()[0]
    assert r > 0.97
    none = toxicity.score(docs_of(spark, [(1, None), (2, ""), (3, "a")]), toxicity.fit([], [b"a"], 0.1)).collect()
    assert [r.score for r in none] == [0.0] * 3
    model = toxicity.fit([b"bad stuff here", b"more bad stuff"] * 5, [b"fine words only", b"good things", b"bad stuff"] * 10, 0.3)
    a, b, c = model.scores([b"such bad stuff", b"good fine words", b""], model.prefilter())
    assert a > 0.5 > b and c < 0.5
    joint = model.scores([b"bad stu", b"ff", b"bad stuff"], model.prefilter())
    assert np.allclose(joint, [model.scores([t], model.prefilter())[0] for t in (b"bad stu", b"ff", b"bad stuff")])


def brute_score(model, text):
    """Presence of each feature, gram by gram, each hashed by itself."""
    weight = dict(zip(model.hashes.tolist(), model.weights.tolist(), strict=True))
    lower = bytes(b + 32 if 65 <= b <= 90 else b for b in text)
    data = b" " + bytes(b if b >= 128 or chr(b).isalnum() else 32 for b in lower) + b" "
    grams = {data[i : i + n] for n in toxicity.GRAMS for i in range(len(data) - n + 1)}
    with np.errstate(over="ignore"):
        found = {int(common.ByteHash(np.frombuffer(g, dtype=np.uint8), common.constants(256, 13)).grams(len(g))[0]) for g in grams}
    return 1 / (1 + np.exp(-(model.bias + sum(weight.get(h, 0.0) for h in found))))


def brute_pu(x, positive, prior, steps=4000, rate=0.5):
    """The same risk by plain gradient descent on small data, without the correction where it isn't needed."""
    w, b = np.zeros(x.shape[1]), np.log(prior / (1 - prior))
    p, u = x[positive].astype(float), x[~positive].astype(float)
    for _ in range(steps):
        fp, fu = p @ w + b, u @ w + b
        gp = -prior / len(p) * np.ones(len(p))  # loss(f) - loss(-f) = -f for the logistic loss
        gu = 1 / (1 + np.exp(-fu)) / len(u)
        assert np.logaddexp(0, fu).mean() >= prior * np.logaddexp(0, fp).mean()
        w, b = w - rate * (p.T @ gp + u.T @ gu + toxicity.DECAY * w), b - rate * (gp.sum() + gu.sum())
    return w, b


def test_toxicity_by_hand():
    model = toxicity.fit([b"bad stuff here", b"more bad stuff"] * 5, [b"fine words only", b"good things", b"bad stuff"] * 10, 0.3)
    texts = [b"Such BAD stuff!", b"", b"good", "fine w\u00f6rds, bad".encode(), b"x" * 40]
    got = model.scores(texts, model.prefilter())
    assert np.allclose(got, [brute_score(model, t) for t in texts])


def test_pu_fit_by_plain_descent():
    rng = np.random.default_rng(5)
    x = np.concatenate((rng.normal(0.7, 1, (200, 2)), rng.normal(0.7, 1, (150, 2)), rng.normal(-0.7, 1, (350, 2)))).astype(np.float32)
    positive = np.arange(700) < 200
    w, b = toxicity.nn_pu_fit(x, positive, 0.3, 3000)
    v, a = brute_pu(x, positive, 0.3)
    assert np.allclose(w, v, atol=0.05) and abs(a - b) < 0.05


def test_excess_keeps_to_the_prior():
    f = np.linspace(-1, 1, 101)
    assert ((f - toxicity.excess(f, 0.1)) >= 0).sum() == 10 and toxicity.excess(f - 1, 0.1) == 0


def test_pu_risk_is_not_driven_below_zero():
    rng = np.random.default_rng(0)
    x = np.concatenate((rng.normal(1, 1, (300, 5)), rng.normal(1, 1, (300, 5)), rng.normal(-1, 1, (700, 5)))).astype(np.float32)
    w, b = toxicity.nn_pu_fit(x, np.arange(1300) < 300, 0.3, 200)
    f = x @ w + b
    assert (f[:600] > 0).mean() > 0.9 and (f[600:] < 0).mean() > 0.9


def brute_path(pieces, word):
    table = {p: (i, s) for p, i, s in pieces.rows}
    best = [(0.0, [])]
    for end in range(1, len(word) + 1):
        found = None
        for start in range(max(0, end - pieces.longest), end):
            sub = word[start:end]
            hit = table.get(sub.replace("▁", "\0").replace(" ", "▁"))
            if hit is None and end - start > 1:
                continue
            i, s = hit if hit else (-1 - ord(sub), pieces.fallback)
            new = (best[start][0] + s, [*best[start][1], i])
            if found is None or new[0] > found[0]:
                found = new
        best.append(found)
    return best[-1][1]


def test_sentence_pieces(spark):
    path = queries.tokenizer_file("piece_bpe_32k.model")
    pieces = sentence_pieces.Pieces(path)
    texts = ["Hello  world", None, "", "naïve ▁ café\n\n  x", "字" * 40 + " " * 50 + "a", "a" * 70, " lead", "trail ", "\ttab\r\n", "😀 ok", "Hello  world"]
    d = docs_of(spark, list(enumerate(texts)))
    got = {r.doc_id: r for r in sentence_pieces.decode(sentence_pieces.encode(spark, d, path, 64), path).collect()}
    for i, t in enumerate(texts):
        assert got[i].decoded == t
        assert got[i].ids == (None if t is None else [x for u in sentence_pieces.units(t) for x in pieces.ids(brute_path(pieces, u))])
    assert sentence_pieces.encode(spark, docs_of(spark, []), path).count() == 0


def test_long_words_are_not_cut(spark):
    path = queries.tokenizer_file("piece_bpe_32k.model")
    pieces = sentence_pieces.Pieces(path)
    texts = [
        "see desleleenpa.90@mail2.example.com now", "https://www.example.org/international/administration?parameters=configuration", "的" * 20 + "中国人民" * 12,
        " " * 41 + "spaces", "x" + " " * 37, "deadbeef" * 30, "thisisaverylongsentencewithoutanyspacesinit😀andsomemoreofit", "a\n" + "b" * 33 + "▁c",
    ]
    got = {r.doc_id: r.ids for r in sentence_pieces.encode(spark, docs_of(spark, list(enumerate(texts))), path, 64).collect()}
    for i, t in enumerate(texts):
        words = re.findall(r" *[^ \n▁]+|[\n▁]| +", " " + t)  # by spaces and newlines alone
        assert got[i] == [x for w in words for x in pieces.ids(brute_path(pieces, w))]


def test_token_tables(spark, sf, tmp_path):
    from tokenizers import Tokenizer

    path = queries.tokenizer_file("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    d = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").unionAll(spark.createDataFrame([(10**9, None), (10**9 + 1, "a  b \n c\t  "), (-5, "don't  stop"), (10**9, "twice")], "doc_id long, text string"))
    rows = token_store.token_tables(spark, d, path, str(tmp_path)).orderBy("start").collect()
    start = 0
    for r, s in zip(rows, sorted(((i, t or "") for i, t in d.collect())), strict=True):
        ids = [*tok.encode(s[1], add_special_tokens=False).ids, 0]
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (s[0], start, len(ids), zlib.crc32(np.array(ids, dtype="<u4").tobytes()))
        start += len(ids)
    found = token_store.lookup(spark, str(tmp_path), [-5, 10**9, 77_777_777]).collect()
    assert sorted(r.doc_id for r in found) == [-5, 10**9, 10**9]
    assert token_store.token_tables(spark, d.limit(0), path).count() == 0


def test_special_tokens_in_a_text():
    from tokenizers import Tokenizer

    path = queries.tokenizer_file("byte_bpe_50k.json")
    tok = Tokenizer.from_file(path)
    texts = ["one <|endoftext|> two", "<|endoftext|>", "a<|endoftext|><|endoftext|> b", "plain text", "", "<|endoftext| >"]
    got = [np.frombuffer(x, dtype="<u4").tolist() for x in token_store.Encoder(path).encode(texts)]
    assert got == [tok.encode(t, add_special_tokens=False).ids for t in texts] and 50256 in got[0]


def test_table_files(tmp_path):
    rng, keep = np.random.default_rng(3), token_store.BLOCK_BYTES
    token_store.BLOCK_BYTES = 256
    try:
        w, data = token_store.Writer(), defaultdict(list)
        for i in sorted(rng.integers(-500, 500, 300).tolist()):
            ids = rng.integers(0, 100_000 if i % 3 else 60_000, rng.integers(1, 40)).astype("<u4")
            data[i].append(ids.tolist())
            w.add(token_store.key_of(i), ids.tobytes())
        r = token_store.Reader(w.close())
        assert len(r.index) > 10 and r.documents == 300
        for i in range(-510, 510):
            assert [x.tolist() for x in r.get(i)] == data.get(i, [])
            assert [x.tolist() for x in r.get(i)] == data.get(i, [])
        token_store._put(str(tmp_path), "one.sst", w.close())
        stored = token_store.Reader(token_store.Stored(str(tmp_path), "one.sst"))
        opened = stored.source.taken
        assert [x.tolist() for x in stored.get(min(data))] == data[min(data)] and stored.source.taken - opened < 2048
        assert stored.get(10_000) == [] and opened < stored.source.size // 4
        assert sum(r.may_have(i) for i in range(10_000, 12_000)) < 100
    finally:
        token_store.BLOCK_BYTES = keep


def test_lcs():
    rng = np.random.default_rng(8)

    def brute(a, b):
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        return t[-1][-1]

    for _ in range(60):
        a, b = rng.integers(0, 6, rng.integers(1, 40)), rng.integers(0, 6, rng.integers(1, 90))
        assert decontamination.lcs(a, b) == brute(a.tolist(), b.tolist())


def test_singular_vectors_of_a_sketch():
    rng = np.random.default_rng(12)
    a = rng.normal(size=(300, 40)) * 0.6 ** np.arange(40) @ np.linalg.qr(rng.normal(size=(40, 40)))[0]
    omega = rng.normal(size=(40, 24))
    size, vectors = decontamination.singular(a.T @ (a @ omega), omega, 8)
    _, s, v = np.linalg.svd(a)
    assert np.allclose(size, s[:8], rtol=1e-3) and np.allclose(np.abs((vectors * v[:8].T).sum(0)), 1, atol=1e-3)
    assert np.allclose(vectors.T @ vectors, np.eye(8), atol=1e-8)
    none, empty = decontamination.singular(np.zeros((40, 24)), omega, 8)
    assert len(none) == 0 and empty.shape == (40, 0)


def test_decontamination(spark):
    rng = np.random.default_rng(9)
    word = lambda: "".join(rng.choice(list("abcdefghijklmnop"), 7))
    items = [(i, " ".join(word() for _ in range(rng.integers(12, 60))) + ".") for i in range(30)] + [(90, None), (91, ""), (92, "tiny item")]
    fill = lambda n: " ".join(word() for _ in range(n))
    docs, leaks = [], set()
    for i in range(120):
        text = fill(rng.integers(0, 400))
        if i % 4 == 0:
            own = items[i % 30][1].split()
            if i % 8 == 0:  # reworded: every sixth word is another
                own = [w if k % 6 else word() for k, w in enumerate(own, 1)]
            text = f"{text} {' '.join(own)}, {fill(rng.integers(0, 300))}"
            leaks.add(i)
        docs.append((i, text))
    docs += [(200, None), (201, ""), (202, "a Tiny, ITEM here"), (203, "tiny other item"), (204, " ".join(items[3][1].split()[:4]))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    d = docs_of(spark, docs)
    got = {r.doc_id: r for r in decontamination.contamination(spark, d, bench).collect()}
    assert {i for i, r in got.items() if r.contaminated} == leaks | {202}
    assert got[12].item_id == 12 and got[202].item_id == 92 and got[200].share == 0 and "bands" in d.columns
    assert decontamination.contamination(spark, d, bench.limit(0)).filter("contaminated").isEmpty()
    keep = decontamination.ROUND_ITEMS
    try:
        decontamination.ROUND_ITEMS = 12
        again = {r.doc_id for r in decontamination.contamination(spark, d, bench).filter("contaminated").collect()}
        assert again == leaks | {202}
    finally:
        decontamination.ROUND_ITEMS = keep


def test_no_leak_is_lost_by_the_cosine(spark):
    rng = np.random.default_rng(19)
    word = lambda: "".join(rng.choice(list("abcdefghijklmnop"), 7))
    phrase = lambda n: " ".join(word() for _ in range(n))
    items = {i: phrase(rng.integers(12, 25)) + "." for i in range(60)} | {i: phrase(300) + "." for i in (60, 61)}
    docs, want = [], {}
    for i in range(40):  # items one after another, as in a leaked benchmark file
        some = rng.choice(60, 10, replace=False).tolist()
        docs.append((i, " ".join(items[j] for j in some)))
        want[i] = min(some)
    for i in (60, 61):  # a long item, whole
        docs.append((i, f"{phrase(90)} {items[i]} {phrase(90)}"))
        want[i] = i
    for i in range(100, 120):  # the passage is full of one rare word of another item
        own, other = items[i - 100], items[i - 90].split()[2]
        docs.append((i, " ".join([other] * 30 + [own] + [other] * 30)))
        want[i] = i - 100
    docs += [(i, phrase(200)) for i in range(200, 230)]
    found = decontamination.contamination(spark, docs_of(spark, docs), spark.createDataFrame(list(items.items()), "item_id long, text string"))
    assert {r.doc_id: r.item_id for r in found.filter("share = 1").collect()} == want and found.filter("contaminated").count() == len(want)


def test_top_k(spark):
    rng = np.random.default_rng(11)
    x = np.round(rng.normal(size=(400, 6)) * 4) / 8
    rows = [(i, v.tolist(), "q") for i, v in enumerate(x)] + [(400, None, ""), (450, [float("nan")] * 6, ""), (500, [1.0, None, 1.0, 1.0, 1.0, 1.0], ""), (550, [1.0, 2.0], ""), (None, [1.0] * 6, ""), (7, [0.5] * 6, ""), (600, [], "")]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>, score string")
    good = [(i, np.floor(256 * np.array(e))) for i, e, _ in rows if i is not None and e and all(c is not None and np.isfinite(c) for c in e)]
    want = set()
    for q, a in good:
        if q % 50 == 0:
            s = sorted((-int(a @ b), i) for i, b in good if i != q and len(a) == len(b))[:5]
            want |= {(q, r, i, -n) for r, (n, i) in enumerate(s, 1)}
    for size in (16_384, 3):
        assert {tuple(r) for r in top_k.top_k(spark, v, round_queries=size).select("query_id", "rank", "vec_id", "score").collect()} == want
    assert top_k.top_k(spark, v.limit(0)).count() == 0


def test_repeated_query_ids_have_ranks_of_their_own(spark):
    rows = [(50, [1.0, 0.0]), (50, [0.0, 1.0]), (1, [2.0, 1.0]), (2, [1.0, 2.0]), (2, [1.0, 2.0]), (100, [3.0, 3.0])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = sorted(tuple(r) for r in top_k.top_k(spark, v, k=3).filter("query_id = 50").select("rank", "vec_id", "score").collect())
    assert got == [(1, 100, 768 * 256), (1, 100, 768 * 256), (2, 1, 512 * 256), (2, 2, 512 * 256), (3, 2, 256 * 256), (3, 2, 512 * 256)]


def test_pivots_of_the_data_eliminate():
    rng = np.random.default_rng(4)
    centres = rng.normal(0, 200, (40, 16))
    c = np.floor(np.repeat(centres, 200, 0) + rng.normal(0, 4, (8000, 16)))
    p, seen = top_k.far_apart(c[::50]), []
    q, best = c[::1000], [[] for _ in c[::1000]]
    for lo in range(0, 8000, 2000):
        part = c[lo : lo + 2000]
        top_k.search_block(q, np.arange(0, 8000, 1000), part, np.arange(lo, lo + 2000), 5, best, seen, (top_k.distances(q, p), top_k.distances(part, p)))
    assert sum(seen) < 0.5 * 8000 * len(q)
    for i, found in enumerate(best):
        score = c @ q[i]
        score[i * 1000] = -np.inf
        assert [v for _, v in found] == np.lexsort((np.arange(8000), -score))[:5].tolist()


def test_pivots_eliminate():
    rng = np.random.default_rng(1)
    c = np.concatenate((rng.normal(0, 5, (3000, 4)), rng.normal(0, 5, (3000, 4)) + 300)).round()
    q, best, seen = c[4000:4001], [[]], []
    for lo in range(0, 6000, 2000):
        top_k.search_block(q, np.array([4000]), c[lo : lo + 2000], np.arange(lo, lo + 2000), 5, best, seen)
    assert sum(seen) < 5500 and [v for _, v in best[0]] == np.lexsort((np.arange(6000), np.where(np.arange(6000) == 4000, 1e18, -(c @ q[0]))))[:5].tolist()


def test_hash_is_of_bytes():
    a, n = common.words_of([b"Ab cd\tab", b"", b"  ab,\n"])
    assert n.tolist() == [3, 0, 1] and a[0] == a[2] != a[3]
    b, _ = common.words_of([b"ab, (cd)"], letters_only=True)
    assert b.tolist() == a[:2].tolist()


def test_a_task_of_the_lattice_takes_about_a_megabyte_of_the_table(spark, tmp_path):
    """Edges of more text in a task filled an executor's memory (found in the pipeline at 0.10 GB)."""
    path = str(tmp_path / "docs")
    letters = np.random.default_rng(5).integers(97, 123, (6, 1_500_000), dtype=np.uint8)
    spark.createDataFrame([(i, x.tobytes().decode()) for i, x in enumerate(letters)], "doc_id long, text string").write.option("compression", "none").parquet(path)
    plan = sentence_pieces.encode(spark, spark.read.parquet(path), queries.tokenizer_file("piece_bpe_32k.model"))._jdf.queryExecution().toString()
    assert max(int(n) for n in re.findall(r"hashpartitioning\(word#\d+, (\d+)\)", plan)) >= 9
