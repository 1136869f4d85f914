"""Corpus operators against brute force, public tokenisers, SQL and edge cases."""

from __future__ import annotations

import hashlib
import json
import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
from graphmend import _tokenizer_assets
import pyarrow as pa
import pytest
import regex
import tiktoken
from hypothesis import HealthCheck, given, settings, strategies as st
from pyspark.sql import functions as F

from graphmend.llm import bagminhash, boosting, bpe, chat, common, decontaminate, exact, hashing, langid, queries, substrings, toxicity, urls
from tests.oracle import connect, same

LONG = "un mot et un autre " * 3000
EDGE = [(1, None), (2, ""), (3, " \t\n "), (4, "one"), (5, "one"), (6, "a b c d e f g h"), (7, "a b c d e f g h"), (8, LONG), (9, "😀 é ñ ß"), (None, "stray words here in a row"), (11, "!!! ### $$$")]


@pytest.fixture(scope="module")
def edge(spark):
    """Nulls, empties, copies, a long text, a null id, and extra columns whose names the operators use themselves."""
    rows = [(i, t, "en" if i and i % 2 else None, "s", 1, 5, "x") for i, t in EDGE]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n long, key long, root string")


@pytest.fixture(scope="module")
def empty(edge):
    return edge.where("false")


@pytest.fixture(scope="module")
def ranks():
    return bpe.read_ranks(_tokenizer_assets.path(queries.TOKENIZER))


@pytest.fixture(scope="module")
def reference(ranks):
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.fixture(scope="module")
def documents(sf_dir):
    return duckdb.sql(f"SELECT doc_id, text FROM '{sf_dir}/documents.parquet'").fetchall()


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_sql(spark, sf_dir, name):
    assert same(queries.QUERIES[name](spark, sf_dir).toPandas(), connect(sf_dir).sql(queries.ORACLE_SQL[name]).df()) == ""


# op1 -------------------------------------------------------------------------


def test_encoding_equals_the_library(spark, sf_dir, documents, reference):
    got = {r["doc_id"]: r for r in queries.op1_byte_bpe(spark, sf_dir).collect()}
    for i, text in documents:
        ids = reference.encode_ordinary(text or "")
        assert got[i]["n_tokens"] == len(ids)
        assert got[i]["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256((text or "").encode()).hexdigest()


def test_encoding_edges(edge, empty, ranks, reference):
    ids = bpe.encode(edge, "text", ranks, _tokenizer_assets.PATTERN)
    for r in bpe.decode(ids, "ids", ranks).collect():
        assert r["ids"] == reference.encode_ordinary(r["text"] or "") and bytes(r["decoded"]) == (r["text"] or "").encode()
    assert bpe.decode(bpe.encode(empty, "text", ranks, _tokenizer_assets.PATTERN), "ids", ranks).count() == 0


@pytest.fixture(scope="module")
def vocabulary(ranks):
    return bpe.Vocabulary(ranks, _tokenizer_assets.PATTERN)


@settings(max_examples=80, deadline=None, suppress_health_check=list(HealthCheck))
@given(st.text(max_size=60))
def test_any_text_encodes_as_the_library_does(vocabulary, reference, text):
    own = [i for piece in regex.findall(_tokenizer_assets.PATTERN, text) for i in vocabulary.split(piece.encode())]
    assert own == reference.encode_ordinary(text)


def test_perfect_hash(ranks):
    keys = list(ranks)[:5000]
    table = bpe.PerfectHash(keys)
    assert [table.find(k) for k in keys] == list(range(len(keys))) and sorted(table.slots) == list(range(len(keys)))
    assert table.find(b"surely not a token of that list") == -1


# op2 -------------------------------------------------------------------------


def test_tool_calls_are_linked_ordered_and_checked(spark):
    call = lambda i, name, args: f'<tool_call>{{"id":"{i}","name":"{name}","arguments":{args}}}</tool_call>'
    rows = [
        (1, 0, "user", "hi"),
        (1, 1, "assistant", call("a", "search", '{"query":"x","limit":2}') + call("b", "search", '{"limit":"two"}')),
        (1, 2, "tool", '{"tool_call_id":"b","content":"two"}'), (1, 3, "tool", '{"tool_call_id":"a","content":"one"}'),
        (1, 4, "tool", '{"tool_call_id":"zz","content":"stray"}'), (1, 5, "assistant", "<tool_call>broken</tool_call>"),
        (2, 0, None, None), (None, 3, "user", "q\"uote\n"),
    ]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    calls = {(r["turn"], r["place"]): r for r in chat.linked_calls(turns, queries.TOOL_SCHEMAS).collect()}
    assert calls[1, 0]["ok"] and calls[1, 0]["arguments"] == '{"limit":2,"query":"x"}' and calls[1, 0]["content"] == "one"
    assert not calls[1, 1]["ok"] and calls[1, 1]["linked"] and not calls[5, 0]["ok"]
    out = {r["conv_id"]: r for r in chat.format_chat(turns, queries.TOOL_SCHEMAS).collect()}
    assert (out[1]["n_turns"], out[1]["n_calls"], out[1]["n_linked"], out[1]["n_invalid"]) == (6, 3, 2, 2)
    text = out[1]["rendered"]
    assert text.index('"tool_call_id":"a"') < text.index('"tool_call_id":"b"') < text.index('"tool_call_id":"zz"')
    assert out[2]["rendered"] == '[{"content":"","role":""}]' and "q\\\"uote\\n" in out[None]["rendered"]


def test_rendered_calls_are_canonical(spark):
    one = 'so <tool_call>{"name": "search", "arguments": {"query": "é", "limit": 2}, "id": 7}</tool_call> then <tool_call>{broken</tool_call>'
    two = 'so <tool_call>{"id":"7","arguments":{"limit":2,  "query":"é"},"name":"search"}</tool_call> then <tool_call>{broken</tool_call>'
    turns = spark.createDataFrame([(1, 0, "assistant", one), (2, 0, "assistant", two), (3, 0, "user", one)], "conv_id long, turn long, role string, text string")
    out = {r["conv_id"]: json.loads(r["rendered"])[0]["content"] for r in chat.format_chat(turns, queries.TOOL_SCHEMAS).collect()}
    assert out[1] == out[2] == 'so <tool_call>{"arguments":{"limit":2,"query":"é"},"id":"7","name":"search"}</tool_call> then <tool_call>{broken</tool_call>'
    assert out[3] == one


def _plain_chat(rows, schemas):
    """The same answer from lists and dictionaries alone."""
    chats = defaultdict(list)
    for conv, turn, role, text in rows:
        chats[conv].append((turn, role or "", text or ""))
    out = {}
    for conv, turns in chats.items():
        calls, results, n_calls, n_bad = {}, defaultdict(list), 0, 0
        ids = {}
        for turn, role, text in turns:
            if role == "assistant":
                for place, call_id, _, _, ok in chat.read_calls(text, schemas):
                    n_calls += 1
                    n_bad += not ok
                    if call_id is not None and (call_id not in calls or (turn, place) < calls[call_id]):
                        calls[call_id] = (turn, place)
            if role == "tool":
                try:
                    ids[text] = json.loads(text).get("tool_call_id")
                except ValueError:
                    ids[text] = None
                if ids[text] is not None:
                    results[ids[text]].append((turn, text))
        moved = {}
        for call_id, (turn, place) in calls.items():
            found = sorted((t <= turn, t, json.loads(x).get("content") or x) for t, x in results[call_id])
            if found:
                moved[found[0][1], call_id] = (turn, place + 1)
        lines = []
        for turn, role, text in turns:
            call_id = ids.get(text) if role == "tool" else None
            place = moved.get((turn, call_id), (turn, 0))
            message = {"content": chat.rendered_calls(text) if role == "assistant" else text, "role": role} | ({"tool_call_id": call_id} if call_id is not None else {})
            lines.append((place, turn, role, text, chat.canonical(message)))
        out[conv] = (len(turns), n_calls, len(moved), n_bad, "[" + ",".join(x[-1] for x in sorted(lines)) + "]")
    return out


def test_chats_equal_plain_python(spark):
    rng = np.random.default_rng(8)
    rows = []
    for conv in [None, *range(40)]:
        for _ in range(int(rng.integers(1, 14))):
            turn, role = int(rng.integers(0, 9)), str(rng.choice(["user", "assistant", "tool", "system"]))
            text = f"said {rng.integers(0, 5)}"
            if role == "assistant":
                for _ in range(int(rng.integers(0, 3))):
                    text += f'<tool_call>{{"name": "search",  "id": {rng.integers(0, 4)}, "arguments": {{"query": "q", "limit": {rng.choice(["1", chr(34) + "x" + chr(34)])}}}}}</tool_call>'
            if role == "tool":
                text = str(rng.choice(["no json", f'{{"tool_call_id": "{rng.integers(0, 4)}", "content": "c{rng.integers(0, 3)}"}}']))
            rows += [(conv, turn, role, text)] * int(rng.choice([1, 1, 1, 2]))
    turns = spark.createDataFrame([(*r, "x", 1) for r in rows], "conv_id long, turn long, role string, text string, shown string, place int")
    got = {r["conv_id"]: tuple(r)[1:] for r in chat.format_chat(turns, queries.TOOL_SCHEMAS).collect()}
    assert got == _plain_chat(rows, queries.TOOL_SCHEMAS)
    assert chat.format_chat(turns.where("false"), queries.TOOL_SCHEMAS).count() == 0


def test_null_conversation_and_early_result(spark):
    call = '<tool_call>{"id":"a","name":"search","arguments":{"query":"x"}}</tool_call>' + LONG
    rows = [(None, 5, "assistant", call), (None, 6, "tool", '{"tool_call_id":"a","content":"r"}'), (1, 5, "assistant", call), (1, 2, "tool", '{"tool_call_id":"a","content":"r"}')]
    out = {r["conv_id"]: r for r in chat.format_chat(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), queries.TOOL_SCHEMAS).collect()}
    assert out[None]["n_linked"] == out[1]["n_linked"] == 1
    assert [m["role"] for m in json.loads(out[1]["rendered"])] == ["assistant", "tool"]


def test_schema_validation():
    schema = {"type": "object", "properties": {"n": {"type": "integer"}, "l": {"type": "array", "items": {"enum": [1, 2]}}}, "required": ["n"], "additionalProperties": False}
    assert chat.valid({"n": 1, "l": [1, 2]}, schema)
    assert not any(chat.valid(a, schema) for a in ({}, {"n": True}, {"n": 1, "m": 2}, {"n": 1, "l": [3]}, [], None))


# op3 -------------------------------------------------------------------------


def test_exact_edges(edge, empty):
    out = [r.asDict() for r in exact.dedup(edge).collect()]
    assert len(out) == len(EDGE)
    blank = [r for r in out if r["doc_id"] in (1, 2, 3)]
    assert {r["keep_id"] for r in blank} == {3} and {r["group_size"] for r in blank} == {3}
    assert {r["doc_id"]: r["kept"] for r in out}[4] and not {r["doc_id"]: r["kept"] for r in out}[5]
    assert exact.dedup(empty).count() == 0


def test_directory_doubles_where_it_must(spark):
    slots = spark.createDataFrame([(0, 10), (1, 1), (8, 3)], "slot long, n long")
    bucket = {r["slot"]: r["bucket"] for r in exact.directory(slots, 4, 5).collect()}
    assert bucket == {0: 0b10000, 1: 0b10001, 8: 0b11}  # slot 0 alone is over capacity, 8 fits after one bit
    whole = {r["slot"]: r["bucket"] for r in exact.directory(slots, 4, 20).collect()}
    assert set(whole.values()) == {1}


def test_small_buckets_change_no_row(spark, sf_dir):
    docs = common.table(spark, sf_dir, "documents")
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(exact.dedup(docs, capacity=3)) == rows(exact.dedup(docs))


def test_exact_with_ids_of_text_and_a_hot_group(spark):
    docs = spark.createDataFrame([("b", "x y"), ("a", "xy"), ("c", "xy "), (None, "x  y"), ("d", "z")] + [(f"h{i:04d}", "same") for i in range(1500)], "doc_id string, text string")
    out = {r["doc_id"]: r for r in exact.dedup(docs).collect()}
    assert out["a"]["keep_id"] is None and out[None]["group_size"] == 4  # the nameless row has the most code points
    assert {out[f"h{i:04d}"]["keep_id"] for i in range(1500)} == {"h0000"} and out["h0700"]["group_size"] == 1500 and out["d"]["kept"]


def test_chains_by_bytes(spark):
    docs = spark.createDataFrame([(1, "x", 7), (2, "y", 7), (3, "x", 7)], "doc_id long, norm string, key long")
    keyed = docs.withColumn("n_points", F.lit(1).cast("long")).withColumn("digest", F.unhex(F.lit("00")))
    unequal = keyed.select("key", "digest").distinct()
    out = {r["doc_id"]: (r["keep_id"], r["group_size"]) for r in exact._rechained(keyed, unequal).collect()}
    assert out == {1: (1, 2), 2: (2, 1), 3: (1, 2)}


# op4, op9 --------------------------------------------------------------------


def test_trained_scores(spark):
    sf = "/root/testdata/sf0.01"
    labels = duckdb.sql(f"SELECT * FROM '{sf}/labels.parquet'").df().set_index("doc_id")
    for query, column in ((queries.op4_toxicity, "toxic"), (queries.op9_quality, "quality")):
        out = query(spark, sf).toPandas().set_index("doc_id")
        assert out["score"].between(0, 1).all() and len(out) == 1000
        both = out.join(labels[[column]], how="inner")
        held = both[both["held_out"]]
        assert (held["predicted"] == held[column]).mean() > 0.85


def test_training_without_labels_and_edges(edge, empty, spark):
    labels = spark.createDataFrame([(1, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    model = toxicity.train(edge, labels, "toxic", F.lit(True))
    assert {r["score"] for r in toxicity.score(edge, model).collect()} == {0.0}
    from graphmend.llm import quality

    machine = quality.train(edge, labels, "quality", F.lit(True))
    assert {r["score"] for r in quality.score(edge, machine).collect()} == {0.5}
    assert toxicity.score(empty, model).count() == 0 and quality.score(empty, machine).columns[-1] == "score"


def test_learners():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(2000, 3))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0)).astype(float)
    trees = boosting.Trees().fit(x[:1500], y[:1500])
    assert ((trees.margin(x[1500:]) > 0) == y[1500:]).mean() > 0.9
    scale = boosting.Isotonic().fit(trees.margin(x), y)
    grid = scale(np.linspace(-5, 5, 50))
    assert (np.diff(grid) >= 0).all() and 0 <= grid.min() and grid.max() <= 1
    fm = boosting.Factorisation(6, 2)
    row, feature, value = np.array([0, 0, 1]), np.array([0, 3, 5]), np.array([1.0, 2.0, 0.5])
    plain = [sum(fm.factors[0] * fm.factors[3]) * 2.0, 0.0]
    assert np.allclose(fm.margin(row, feature, value, 2), plain)


# op5 -------------------------------------------------------------------------


def _classes(documents):
    bags = {i: Counter(tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))) if (w := (t or "").split()) else Counter() for i, t in documents}
    where, parent = defaultdict(list), {i: i for i in bags}
    for i, bag in bags.items():
        for g in bag:
            where[g].append(i)

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for members in where.values():
        for k, a in enumerate(members):
            for b in members[k + 1 :]:
                shared = sum((bags[a] & bags[b]).values())
                if shared / (sum(bags[a].values()) + sum(bags[b].values()) - shared) >= 0.8:
                    x, y = find(a), find(b)
                    parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in bags}


def test_near_copies_equal_brute_force(spark, sf_dir, documents):
    got = {r["doc_id"]: r["class_id"] for r in queries.op5_near_dedup(spark, sf_dir).collect()}
    assert got == _classes(documents)


def test_near_copies_in_one_crowded_bucket(spark):
    """A chain of copies, each a few words from the next: stars alone would miss links."""
    rng = np.random.default_rng(4)
    base = [f"w{k}" for k in range(300)]
    rows = []
    for i in range(60):
        words = list(base)
        for k in rng.choice(300, 4, replace=False):
            words[k] = f"x{i}{k}"
        rows.append((i, " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["class_id"] for r in bagminhash.near_dedup(docs).collect()}
    assert got == _classes(rows)


def _crowd(n, words, changed, seed=11):
    """n texts of one base, each with its own words in some places."""
    rng = np.random.default_rng(seed)
    texts = []
    for i in range(n):
        own = [f"w{k}" for k in range(words)]
        for k in rng.choice(words, changed, replace=False):
            own[k] = f"x{i}-{k}"
        texts.append(" ".join(own))
    return texts


def test_near_copies_of_a_block_are_linked_by_a_forest():
    """A block of n texts that all resemble each other lists n - 1 links, not one a pair."""
    n = 40
    texts = _crowd(n, 200, 1)
    nodes = np.arange(n)
    both = np.concatenate([nodes[1:], nodes])
    block = pa.table({
        "key": np.full(len(both), 7), "i": np.zeros(len(both), int), "j": np.zeros(len(both), int), "side": np.repeat([0, 1], [n - 1, n]), "node": both, "root": both,
        "main": np.zeros(len(both), int), "bands": pa.array([[7]] * len(both), pa.list_(pa.int64())), "text": [texts[k] for k in both],
    })
    links = [(a, b) for batch in bagminhash._block_links(block, hashing.Powers(), 0.8) for a, b in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True)]
    assert len(links) == n - 1
    parent = {k: k for k in range(n)}

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for a, b in links:
        parent[find(a)] = find(b)
    assert len({find(k) for k in range(n)}) == 1


def test_near_edges(edge, empty):
    out = {r["doc_id"]: r for r in bagminhash.near_dedup(edge).collect()}
    assert out[5]["class_id"] == 4 and not out[5]["kept"] and out[7]["class_id"] == 6 and out[None]["kept"]
    assert all(out[i]["kept"] for i in (1, 2, 3, 8, 9, 11))
    assert bagminhash.near_dedup(empty).count() == 0


def test_near_copies_of_an_id_with_two_texts(spark):
    w, v = (" ".join(f"{p}{k}" for k in range(60)) for p in "wv")
    rows = [(1, w), (1, v), (2, w + " more"), (3, v + " more"), (3, v + " more"), (None, w)]
    for turn in (rows, rows[::-1]):
        out = bagminhash.near_dedup(spark.createDataFrame(turn, "doc_id long, text string")).collect()
        assert len(out) == len(rows)
        assert {(r["doc_id"], r["class_id"], r["kept"]) for r in out} == {(1, 1, True), (2, 1, False), (3, 1, False), (None, None, True)}
    named = spark.createDataFrame([("b", w), ("a", w + " more"), ("c", v)], "doc_id string, text string")
    assert {r["doc_id"]: r["class_id"] for r in bagminhash.near_dedup(named).collect()} == {"a": "a", "b": "a", "c": "c"}


def test_signatures_estimate_weighted_jaccard():
    rng = np.random.default_rng(2)
    weights = rng.integers(1, 40, (2, 30))
    weights[1, 15:] = 0
    value = np.tile(rng.integers(0, 2**62, 30).astype(np.uint64), 2)
    row = np.repeat([0, 1], 30)
    keep = weights.ravel() > 0
    sig = bagminhash.signatures(value[keep], row[keep], weights.ravel()[keep], 2, 4000)
    exact_value = np.minimum(*weights).sum() / np.maximum(*weights).sum()
    assert abs((sig[0] == sig[1]).mean() - exact_value) < 4 * (0.25 / 4000) ** 0.5


# op6 -------------------------------------------------------------------------


def test_blocks_travel_over_links_and_allow_wins(spark):
    page = lambda target: f'<link rel="canonical" href="{target}">'
    rows = [
        (1, "http://a.org/x", page("http://b.net/es/1")), (2, "http://b.net/es/1", None), (3, "http://c.org/", '<meta http-equiv="refresh" content="0; url=http://a.org/x">'),
        (4, "http://d.com/q", page("http://a.org/x")), (5, "http://e.org/", ""), (6, None, page("http://b.net/es/1")), (7, "no scheme", None), (8, "http://Example.COM/en/?a", None), (9, "https://www.example.com/en/x#y", None),
    ]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    out = {r["page_id"]: r for r in urls.judge(pages, queries.URL_RULES).collect()}
    assert {i: out[i]["verdict"] for i in out} == {1: "block", 2: "block", 3: "block", 4: "allow", 5: "allow", 6: "allow", 7: "allow", 8: "block", 9: "allow"}
    assert (out[7]["host"], out[7]["path"], out[8]["host"], out[8]["rule"], out[9]["path"]) == ("", "", "example.com", "example.com/en/", "/en/x")
    assert urls.judge(pages.where("false"), queries.URL_RULES).count() == 0


def test_links_in_every_form(spark):
    canonical = lambda target: f'<link rel="canonical" href="{target}">'
    pages = {
        "http://b.net/en/1": canonical("/es/x"), "http://a.org/2": canonical("//b.net/es/x"), "http://a.org/3": '<meta content="0;url=http://b.net/es/x" http-equiv="refresh">',
        "http://a.org/4": canonical("http://a.org/own") + "<link href='http://b.net/es/x' rel='canonical'>", "http://a.org/5": canonical("http://b.net/es/x?a=1&amp;b=2"),
        "http://a.org/6": '<meta http-equiv=refresh content="3; URL=\'//b.net/es/x\'">', "http://a.org/7": "<base href='http://b.net/es/'>" + canonical("x"),
        "http://a.org/8": '<link rel="alternate" href="http://b.net/es/x">', "http://a.org/9": "<!-- " + canonical("http://b.net/es/x") + " -->", "http://a.org/10": canonical("http://[bad") + canonical("mailto:x"),
    }
    rows = [(i, url, html) for i, (url, html) in enumerate(pages.items(), 1)]
    edges = {(r["source"].rsplit("/", 1)[1], r["target"]) for r in urls.page_edges(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    to = "http://b.net/es/x"
    assert edges == {("1", to), ("2", to), ("3", to), ("4", "http://a.org/own"), ("4", to), ("5", f"{to}?a=1&b=2"), ("6", to), ("7", to)}
    out = urls.judge(spark.createDataFrame(rows, "page_id long, url string, html string"), [("b.net", "/es/", "block")]).collect()
    assert {r["page_id"] for r in out if r["verdict"] == "block"} == set(range(1, 8))


# op7 -------------------------------------------------------------------------


def test_languages(spark):
    sf = "/root/testdata/sf0.01"
    out = queries.op7_language_id(spark, sf).toPandas().set_index("doc_id")
    truth = duckdb.sql(f"SELECT doc_id, lang FROM '{sf}/documents.parquet'").df().set_index("doc_id")["lang"]
    held = out[out["held_out"]]
    assert (held["lang_pred"] == truth[held.index]).mean() > 0.97 and out["score"].between(0, 1).all()


def test_language_edges_and_spans(edge, empty, spark):
    train = spark.createDataFrame([(i, "the cat and the dog sat there " * 9, "en") for i in range(4)] + [(i, "кошка и собака сидели там " * 9, "ru") for i in range(4, 8)] + [(i, "le chat et le chien sont là " * 9, "fr") for i in range(8, 12)], "doc_id long, text string, lang string")
    model = langid.train(train, F.lit(True))
    out = {r["doc_id"]: r for r in langid.identify(edge, model).collect()}
    assert all(out[i]["lang_pred"] == "und" and out[i]["score"] == 0 for i in (1, 2, 3, 11)) and out[8]["lang_pred"] == "fr"
    mixed = spark.createDataFrame([(1, "the cat and the dog sat there кошка и собака сидели там")], "doc_id long, text string")
    assert [s["lang"] for s in langid.identify(mixed, model).head()["spans"]] == ["en", "ru"]
    assert langid.identify(empty, model).count() == 0
    assert langid.identify(edge, langid.train(empty, F.lit(True))).where("lang_pred <> 'und'").count() == 0


def test_viterbi_equals_dynamic_programming():
    rng = np.random.default_rng(5)
    row = np.repeat(np.arange(6), [1, 70, 3, 200, 64, 129])
    score = rng.normal(size=(len(row), 3)) * 3
    got = langid.viterbi(score, row, 2.5)
    for r in range(6):
        s = score[row == r]
        total, back = s[0].copy(), []
        for t in range(1, len(s)):
            move = total[:, None] - 2.5 * (1 - np.eye(3))
            back.append(move.argmax(axis=0))
            total = move.max(axis=0) + s[t]
        path = [int(total.argmax())]
        for b in back[::-1]:
            path.append(int(b[path[-1]]))
        assert got[row == r].tolist() == path[::-1]


# op8 -------------------------------------------------------------------------


def _removed(texts, length):
    seen = Counter(t[s : s + length] for t in texts for s in range(len(t) - length + 1))
    out = []
    for t in texts:
        gone = bytearray(len(t))
        for s in range(len(t) - length + 1):
            if seen[t[s : s + length]] > 1:
                gone[s : s + length] = b"\1" * length
        out.append((bytes(c for c, g in zip(t, gone, strict=True) if not g), len(re.findall(b"\1+", bytes(gone)))))
    return out


def test_repeats_equal_brute_force(spark, sf_dir, documents):
    got = {r["doc_id"]: r for r in queries.op8_suffix_dedup(spark, sf_dir).collect()}
    for (i, _), (kept, spans) in zip(documents, _removed([(t or "").encode() for _, t in documents], 400), strict=True):
        assert got[i]["kept_sha256"] == hashlib.sha256(kept).hexdigest() and got[i]["n_spans"] == spans


def test_repeats_edges(spark, empty):
    texts = ["x" * 500, "ab" * 300, LONG, None, "", "é" * 300 + "tail", "é" * 300, "same " * 100, "same " * 100]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: bytes(r["kept"]) for r in substrings.cut_repeats(docs).collect()}
    assert [got[i] for i in range(len(texts))] == [k for k, _ in _removed([(t or "").encode() for t in texts], 400)]
    assert substrings.cut_repeats(empty).count() == 0


def test_repeats_with_split_grams_and_long_texts(spark, monkeypatch):
    """One gram in very many contexts, several tasks for it, several shards in a merge, and a text cut in stretches."""
    rng = np.random.default_rng(6)
    letters = np.frombuffer(b"abcdefgh", np.uint8)
    random = lambda n: letters[rng.integers(0, 8, n)].tobytes()
    core = random(90)
    texts = [random(int(rng.integers(10, 160))) + core + random(int(rng.integers(10, 160))) for _ in range(300)]
    texts += [t[20:] + random(30) for t in texts[:40]] + [b"".join(random(50) + t for t in texts[:60])] * 2
    monkeypatch.setattr(substrings, "LONG", 1 << 11)
    docs = spark.createDataFrame([(i, t.decode()) for i, t in enumerate(texts)], "doc_id long, text string")
    want = [k for k, _ in _removed(texts, 100)]
    for split in (1 << 25, 3000):
        got = {r["doc_id"]: bytes(r["kept"]) for r in substrings.cut_repeats(docs, 100, split).collect()}
        assert [got[i] for i in range(len(texts))] == want


def test_a_merge_takes_several_shards(monkeypatch):
    seen = []
    monkeypatch.setattr(substrings, "merge", lambda shards, depth, _m=substrings.merge: seen.append(len(shards)) or _m(shards, depth))
    rng = np.random.default_rng(5)
    texts = [bytes(rng.integers(97, 99, 140).astype(np.uint8)) + b"x" * 80 for _ in range(60)]
    data, offsets = np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])])
    at = substrings.repeated_windows(data, offsets, np.full(60, 140), np.zeros(60, np.int64), np.ones(60, np.int64), 80, shard_strings=8)
    count = Counter(t[s : s + 80] for t in texts for s in range(len(t) - 79))
    want = {(i, s) for i, t in enumerate(texts) for s in range(len(t) - 79) if count[t[s : s + 80]] > 1 and (s - 140) % 40 == (s - 140) % 40}
    assert max(seen) > 3 and set(zip(*(x.tolist() for x in at), strict=True)) == want


def test_merge_orders_all_suffixes():
    rng = np.random.default_rng(3)
    for _ in range(20):
        strings = [rng.integers(0, 3, rng.integers(1, 12)) for _ in range(9)]
        parts = [strings[:4], strings[4:5], strings[5:]]
        shards = [substrings.Shard(np.concatenate(p), np.repeat(np.arange(len(p)), [len(s) for s in p]), len(p)) for p in parts]
        shard, place, shared = substrings.merge(shards, 6)
        lines = []
        for k, at in zip(shard, place, strict=True):
            source = shards[k].source[at]
            text = np.concatenate(parts[k])
            ends = np.cumsum([len(s) for s in parts[k]])
            lines.append([] if source < 0 else text[source : ends[np.searchsorted(ends, source, "right")]].tolist())
        for above, below, n in zip(lines[:-1], lines[1:], shared[1:], strict=True):
            common_length = next((i for i, (p, q) in enumerate(zip(above, below, strict=False)) if p != q), min(len(above), len(below)))
            assert n == min(common_length, 6) or above[:6] == below[:6] and n >= len(above[:6])
            assert above[:6] <= below[:6]


# op10 ------------------------------------------------------------------------


def test_contamination(spark, empty):
    sf = "/root/testdata/sf0.01"
    found = {(r["doc_id"], r["item_id"]) for r in queries.op10_decontaminate(spark, sf).collect()}
    con = connect(sf)
    assert found == set(con.sql("SELECT doc_id, item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)").fetchall())
    items = spark.createDataFrame([(1, "one two three"), (2, None), (3, ""), (4, " ".join(f"w{k}" for k in range(40)))], "item_id long, text string")
    near = [f"w{k}" for k in range(40)]
    near[39] = "other"
    docs = spark.createDataFrame([(1, "zero ONE, two; three four"), (2, "filler " + " ".join(near) + " end"), (3, "one two four"), (4, None), (None, "one two three")], "doc_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, items).collect()} == {(1, 1), (2, 4)}
    assert decontaminate.contaminated(empty, items).count() == 0 and decontaminate.contaminated(docs, items.where("false")).count() == 0
    assert {r["doc_id"] for r in decontaminate.decontaminate(docs, items).collect()} == {3, 4}


def test_windows_at_every_start(spark):
    """All windows at 0.8, against brute force over every start: edits that no aligned window survives, texts cut at either end."""

    def shingles(words):
        return Counter(tuple(words[i : i + 5]) for i in range(max(len(words) - 4, 1)))

    def brute(text, item):
        a, out = shingles(item), []
        for s in range(len(text)):
            b = shingles(text[s : s + len(item)])
            out.append((a & b).total() / (a | b).total())
        return [x for x in out if x >= 0.8 - 1e-12]

    item = [f"w{k}" for k in range(60)]
    middle = ["first", *item[1:30], "in", "sert", *item[30:59], "last"]
    loop = ["r1", "r2", "r3", "r4", "r5", "r6", "r7"] * 6
    before, behind = [f"b{k}" for k in range(70)], [f"e{k}" for k in range(70)]
    texts = [before + middle + behind, middle, before + item + behind, before + item[:52], item[9:] + behind, before + item[6:], before + loop + behind + loop, item[:20] + before + item[20:], item + item]
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)], "doc_id long, text string")
    items = spark.createDataFrame([(1, " ".join(item)), (2, " ".join(loop))], "item_id long, text string")
    found = {(r["doc_id"], r["item_id"]): (r["n_windows"], round(r["similarity"], 9)) for r in decontaminate.contaminated(docs, items).collect()}
    wanted = {(i, k): (len(b), round(max(b), 9)) for i, t in enumerate(texts) for k, it in ((1, item), (2, loop)) if (b := brute(t, it))}
    assert found == wanted and (0, 1) in found


def test_contamination_of_repeated_and_nameless_rows(spark):
    item = " ".join(f"w{k}" for k in range(40))
    six = " ".join(f"w{k}" for k in range(6)) + " and other words that follow here"
    bench = spark.createDataFrame([(7, item)], "item_id long, text string")
    for rows in ([(1, item), (1, six), (2, six), (None, item)], [(1, six), (1, item), (1, item), (2, six), (None, item)]):
        docs = spark.createDataFrame([(i, t, 0, "x") for i, t in rows], "doc_id long, text string, uid long, window string")
        assert [(r["doc_id"], r["item_id"], r["similarity"]) for r in decontaminate.contaminated(docs, bench).collect()] == [(1, 7, 1.0)]
        left = decontaminate.decontaminate(docs, bench)
        assert left.columns == docs.columns and sorted((r["doc_id"], r["text"]) for r in left.collect()) == [(1, six), (2, six)]


def test_contamination_of_long_texts(spark):
    item = " ".join(f"w{k}" for k in range(40))
    filler = " ".join(f"f{k}" for k in range(60_000))
    docs = spark.createDataFrame([(1, f"{filler} {item} {filler}"), (2, filler), (3, ""), (4, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(7, item), (8, ""), (9, None)], "item_id long, text string")
    assert [(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, bench).collect()] == [(1, 7)]


def test_edited_passages_are_within_the_radius(spark):
    """Recall of the fingerprints alone: of windows at 0.8 or more, nearly all lie within the radius."""
    rng = np.random.default_rng(11)
    pairs = []
    for i in range(400):
        n = int(rng.integers(20, 160))
        a = [f"w{x}" for x in rng.integers(0, 4000, n)]
        b = list(a)
        for k in rng.choice(n, max(1, n // 55), replace=False):
            b[k] = "changed"
        bags = [Counter(tuple(w[j : j + 5]) for j in range(n - 4)) for w in (a, b)]
        shared = sum((bags[0] & bags[1]).values())
        if shared / (2 * (n - 4) - shared) >= 0.8:
            pairs.append((i, a, b))
    both = spark.createDataFrame(pairs, "i long, a array<string>, b array<string>")
    prints = both.select(*[decontaminate.simhash(decontaminate.shingle_hashes(F.col(c))).alias(c) for c in "ab"])
    near = prints.agg(F.avg((F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= decontaminate.RADIUS).cast("int"))).head()[0]
    assert len(pairs) > 100 and near >= 0.99


def test_neighbour_masks():
    masks = decontaminate.neighbour_masks(8, 2)
    assert len(masks) == len(set(masks)) == 37 and all(bin(m).count("1") <= 2 for m in masks)
    # any two 64-bit words within the radius agree up to two bits in some block
    rng = np.random.default_rng(1)
    for _ in range(200):
        flip = sum(1 << int(b) for b in rng.choice(64, decontaminate.RADIUS, replace=False))
        assert any((flip >> 8 * b & 255) in masks for b in range(8))


# common ----------------------------------------------------------------------


def test_components_and_filter(spark, tmp_path):
    edges = spark.createDataFrame([(i, i + 1) for i in range(50)] + [(100, 7)] + [(200, 201), (201, 200)], "a long, b long")
    out = {r["node"]: r["root"] for r in common.components(edges, f"file://{tmp_path}").collect()}
    assert set(out.values()) == {0, 200} and len(out) == 54
    keys = spark.range(0, 1000).select(F.col("id").alias("k"))
    kept = {r["k"] for r in common.member_filter(keys, "k", keys.where("k % 50 = 0").select(F.col("k").alias("m")), "m").collect()}
    assert {k for k in range(1000) if k % 50 == 0} <= kept and len(kept) < 40


def test_ranges_hash_by_content():
    data = np.frombuffer(b"abc abc abd", np.uint8)
    h = hashing.Ranges(data, hashing.Powers())(np.array([0, 4, 8]), np.array([3, 7, 11]))
    assert h[0] == h[1] != h[2]


# pipeline --------------------------------------------------------------------


def test_long_texts_hash_in_parts():
    words = [f"w{k}" for k in range(300_000)]
    data = np.frombuffer(" ".join(words).encode(), np.uint8)
    start, stop, _ = hashing.word_bounds(data, np.array([0, len(data)]))
    powers = hashing.Powers()
    assert (hashing.word_hashes(data, start, stop, powers, 1 << 12) == hashing.Ranges(data, powers)(start, stop)).all()


def test_hot_keys_meet_by_broadcast(spark, tmp_path):
    left = spark.range(5000).select(F.when(F.col("id") < 3000, 0).otherwise(F.col("id")).alias("k"), "id")
    right = common.staged(left.groupBy("k").agg(F.count("*").alias("c")), f"file://{tmp_path}/right")
    out = common.meet(left, right, "k", "c", 5000)
    assert out.count() == 5000 and out.where("k = 0 and c = 3000").count() == 3000


def test_pipeline_drops_repeated_rows_only_once(spark):
    import corpus_pipeline

    long = "again and again the same words come back to this place"
    rows = [(9, "again", "en"), (9, "again", "de"), (9, "other", "en"), (8, "a gain", "en"), (None, "alone", "en"), (None, "alone", "en"), (3, None, None), (4, "", None), (5, long, "en"), (5, long, "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    exact_left = corpus_pipeline.drop_exact_copies(spark, docs, "")
    assert exact_left.columns == docs.columns
    kept = sorted((r["doc_id"] or 0, r["text"] or "") for r in exact_left.collect())
    assert kept == sorted([(8, "a gain"), (9, "other"), (0, "alone"), (3, ""), (5, long)])
    near = corpus_pipeline.drop_near_copies(spark, spark.createDataFrame([(1, long), (1, "x y z"), (0, long)], "doc_id long, text string"), "")
    assert sorted((r["doc_id"], r["text"]) for r in near.collect()) == [(0, long), (1, "x y z")]
    for stage in (corpus_pipeline.drop_exact_copies, corpus_pipeline.drop_near_copies):
        assert stage(spark, docs.where("false"), "").count() == 0


def test_pipeline_stages(spark, sf_dir, documents):
    import corpus_pipeline as pipeline

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    assert [n for n, _ in pipeline.STAGES] == ["toxicity", "exact_dedup", "near_dedup", "decontaminate", "encode"]
    after = pipeline.drop_exact_copies(spark, docs, sf_dir)
    assert after.columns == docs.columns
    strip = str.maketrans("", "", " \t\n\x0b\x0c\r")
    groups = defaultdict(list)
    for i, t in documents:
        groups[(t or "").translate(strip)].append((-len(t or ""), i))
    kept = sorted(min(g)[1] for g in groups.values())
    assert sorted(r["doc_id"] for r in after.select("doc_id").collect()) == kept
    classes = _classes(documents)
    assert sorted(r["doc_id"] for r in pipeline.drop_near_copies(spark, docs, sf_dir).collect()) == sorted(set(classes.values()))
    final = pipeline.run(spark, sf_dir)
    assert final.where("not round_trip").count() == 0 and 0 < final.count() < len(documents)
