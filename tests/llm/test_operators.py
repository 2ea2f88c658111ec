"""Small tables with nulls, blanks, ties, repeats and clashing names, against brute force."""

import hashlib
import json
import math
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathunion.llm import hash_ring, itq, lang_id, line_dedup, mixing, packing, quality_rules, quotes, set_sketch, suffix_dedup, suffix_sort
from pathunion.llm.common import components
from pathunion.llm.registry import ORACLES, QUERIES

DOCS = "doc_id long, text string, lang string, source string, n_chars long, _row string, id int, text_crc32 string"


def prose(rng, n):
    return " ".join("".join(rng.choice(["tha", "on", "er", "ist", "ve", "qu", "é"]) for _ in range(rng.randint(1, 4))) for _ in range(n))


@pytest.fixture(scope="module")
def table(spark):
    """Odd documents and columns whose names clash with those of the operators."""
    rng = random.Random(3)
    base = prose(rng, 300)
    texts = [None, "", " \t\n\x0b", "one", "Two words", base, base, base.upper(), base + " more words here", "\n".join(["same line here"] * 30), "a" * 3000, prose(rng, 6000), "x " * 500]
    texts += [prose(rng, rng.randint(1, 120)) for _ in range(40)]
    texts += [prose(rng, 40) + " " + base[:400] + " " + prose(rng, 40) for _ in range(4)]
    rows = [(i, t, ["en", "fr", None][i % 3], ["b", "a", None, "é"][i % 4], len(t or ""), "r", i, "c") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def rows_of(df):
    return [r.asDict() for r in df.collect()]


def test_registry_is_whole():
    assert sorted(int(k[2:].split("_")[0]) for k in QUERIES) == list(range(1, 11)) and set(ORACLES) <= set(QUERIES)


def test_components(spark):
    rng = random.Random(1)
    edges = [(i, i + 1) for i in range(0, 60)] + [(100, x) for x in range(101, 160)] + [(rng.randint(200, 260), rng.randint(200, 260)) for _ in range(40)] + [(5, 5), (None, 3)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {r["id"]: r["component"] for r in rows_of(components(spark.createDataFrame(edges, "a long, b long")))}
    assert got == {x: find(x) for x in root}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# 1 ----------------------------------------------------------------------------------------------------------------


def test_vectors(spark):
    rng = np.random.default_rng(2)
    base = rng.standard_normal((30, 16))
    rows = []
    for i in range(200):
        v = base[i % 30] + rng.standard_normal(16) * rng.choice([0.01, 0.05, 0.2])
        rows.append((i, [float(np.float32(x)) for x in v], int(i % 3), "x"))
    rows += [(200, None, 1, "x"), (201, [0.0] * 16, 1, "x"), (202, [float("nan")] * 16, 1, "x"), (203, [1.0] * 8, 1, "x"), (204, rows[0][1], None, "x"), (205, rows[0][1], 0, "x"), (206, [None] + [1.0] * 15, 0, "x")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int, code string")
    got = {r["vec_id"]: r for r in rows_of(itq.near_vectors(df))}
    ok = [r for r in rows if r[0] < 200 or r[0] == 205]
    x = np.array([r[1] for r in ok])
    x = np.array(x, dtype=np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    near = (x @ x.T >= 0.98) & (np.array([r[2] for r in ok])[:, None] == np.array([r[2] for r in ok])[None])
    np.fill_diagonal(near, False)
    links = sum(got[r[0]]["n_links"] for r in ok)
    assert len(got) == len(rows) and links >= 0.9 * near.sum() > 0
    assert all(got[r[0]]["n_links"] <= near[i].sum() for i, r in enumerate(ok))
    assert got[205]["n_links"] >= 1 and got[205]["component_id"] == got[0]["component_id"]
    for i in (200, 201, 202, 203, 204, 206):
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (0, i, True)
    none = spark.createDataFrame([], "vec_id long, embedding array<float>, label int")
    assert itq.near_vectors(none).count() == 0


def test_vectors_of_every_length(spark):
    """Each length links with itself alone; repeated ids, ties, a very long vector and an empty one."""
    rng = np.random.default_rng(4)
    rows = [(i, [float(np.float32(x)) for x in rng.standard_normal(16)], 1) for i in range(40)]
    eight, long = [1.0, 2.0] * 4, [float(np.float32(x)) for x in rng.standard_normal(5000)]
    rows += [(100, eight, 1), (101, eight, 1), (102, eight + [0.0] * 8, 1), (103, [2 * x for x in eight], 1), (104, eight, 2), (105, [], 1), (106, [3.0], 1), (107, [5.0], 1), (108, [-5.0], 1)]
    rows += [(200, long, 1), (201, long, 1), (300, eight, 3), (300, eight, 3), (300, [-1.0] * 8, 3), (301, eight, 3)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("h", F.lit("clash")).withColumn("d", F.lit(0))
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in rows_of(itq.near_vectors(df)) if r["vec_id"] < 300}
    assert got[100] == (2, 100, True) and got[101] == (2, 100, False) and got[103] == (2, 100, False)
    assert got[102] == (0, 102, True) and got[104] == (0, 104, True) and got[105] == (0, 105, True) and got[108] == (0, 108, True)
    assert got[106] == (1, 106, True) and got[107] == (1, 106, False) and got[200] == (1, 200, True) and got[201] == (1, 200, False)
    with pytest.raises(ValueError, match="lengths"):
        itq.near_vectors(df, max_lengths=2)
    assert [itq.table_width(n, 64) for n in (100, 10**7, 10**9, 10**12)] == [16, 17, 21, 21] and itq.table_width(5, 8) == 8


# 2 ----------------------------------------------------------------------------------------------------------------


def brute_word(word, v, p):
    s = lang_id.MARK + word

    def total(at):
        if at == len(s):
            return np.ones(p.shape[1])
        out = np.zeros(p.shape[1])
        for e in range(at + 1, len(s) + 1):
            if s[at:e] in v.id:
                out = out + p[v.id[s[at:e]]] * total(e)
        if s[at] not in v.id:
            out = out + np.prod([p[v.byte[b]] for b in s[at].encode()], axis=0) * total(at + 1)
        return out

    return np.log(total(0))


def test_forward_sums_all_segmentations():
    path = lang_id.default_vocabulary()
    v = lang_id.Vocabulary(path)
    pieces = lang_id.Pieces(v)
    p = np.random.default_rng(0).dirichlet(np.ones(v.size), 3).T
    words = ["the", "information", "über", "naïve,", "x", "東京", "🙂a", "aaaa"]
    got = lang_id.log_words(words, v, pieces, p)
    for w, g in zip(words, got, strict=True):
        assert np.allclose(g, brute_word(w, v, p))
    long = "information" * 8
    assert np.allclose(lang_id.log_words([long], v, pieces, p)[0], lang_id.forward(v.lattice(long), p, len(long) + 1)[1][-1])
    counts = np.array([[2.0, 0, 1]])
    e = lang_id.expected(["information"], counts, v, pieces, p)
    assert np.allclose(e, lang_id._expected_long("information", counts[0], v, p))


def test_language(spark, table, empty):
    en, fr = "the house and the street of this town with that", "la maison et la rue de cette ville avec une autre"
    rows = [(i, " ".join(random.Random(i).sample((en if i % 2 else fr).split(), 6)), "en" if i % 2 else "fr") for i in range(60)] + [(90, None, "en"), (91, "12 34 !", "en"), (92, en, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    path = lang_id.default_vocabulary()
    names, p = lang_id.learn(df.where("doc_id % 3 != 0"), "doc_id", "text", "lang", path)
    got = {r["doc_id"]: r for r in rows_of(lang_id.predict(df, "doc_id", "text", names, p, path))}
    assert names == ["en", "fr"] and all(got[i]["lang_pred"] == ("en" if i % 2 else "fr") and 0.5 <= got[i]["score"] <= 1 for i in range(60))
    assert (got[90]["lang_pred"], got[90]["score"]) == ("und", 0.0) and got[91]["lang_pred"] == "und" and got[92]["lang_pred"] == "en"
    names, p = lang_id.learn(empty, "doc_id", "text", "lang", path)
    assert names == [] and {r["lang_pred"] for r in rows_of(lang_id.predict(table, "doc_id", "text", names, p, path))} == {"und"}


# 3 ----------------------------------------------------------------------------------------------------------------


def test_sample_is_the_first_rows_by_hash(spark):
    rows = [(i, f"t{i}", "ab"[i % 10 == 0]) for i in range(900)] + [(None, "n", "a"), (3, "again", "b"), (5, "x", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("text2", F.lit(1))
    languages, sample = lang_id.sample_rows(df, "doc_id", "lang", "text", 50, 10)
    got = {}
    for r in rows_of(sample):
        got.setdefault(r["lang"], []).append(r["text"])
    h = {r["text"]: (r["lang"], r["h"]) for r in rows_of(df.select("text", "lang", F.xxhash64(F.lit("lid"), F.col("doc_id")).alias("h")))}
    assert languages == ["a", "b"] and len(got["a"]) == len(got["b"]) == 50
    for lang, texts in got.items():
        by = sorted((t for t in h if h[t][0] == lang), key=lambda t: (h[t][1] % (1 << 62), h[t][1], t))
        assert set(texts) <= set(by[: 2 * (50 + 50) + 60])
    with pytest.raises(ValueError, match="languages"):
        lang_id.sample_rows(df, "doc_id", "lang", "text", 50, 1)


def test_rare_quotas_are_filled_from_several_blocks(spark):
    """A block that holds one long document does not stop its source short of the target."""
    rng = random.Random(3)
    rows = [(i, "w " * (300 if i % 20 == 0 else rng.randint(1, 9)), "a") for i in range(400)] + [(1000 + i, "w " * 40, "b") for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    for seed in range(3):
        got = rows_of(mixing.mix(df, block_docs=8, seed=seed)[0])
        for s, ids in (("a", range(400)), ("b", range(1000, 1200))):
            mine = [r for r in got if r["doc_id"] in ids]
            assert abs(sum(r["taken"] for r in mine) - mine[0]["target"]) <= 40, (s, seed)


def test_targets():
    assert mixing.fill_targets([100, 100, 100], [1, 2, 3]) == [50.0, 100.0, 150.0]
    t = mixing.fill_targets([10, 1000, 10], [1, 2, 3])
    assert sum(t) == pytest.approx(1020) and t[0] == 30 and t[2] == 30
    assert mixing.fill_targets([0, 0], [1, 2]) == [0.0, 0.0] and mixing.fill_targets([], []) == []


def test_split_tree_is_exact():
    c = mixing.split_tree([100, 7, 0, 33], 6, seed=4)
    assert c.sum(axis=1).tolist() == [100, 7, 0, 33] and max(c.sum(axis=0)) - min(c.sum(axis=0)) <= 1
    assert (c == mixing.split_tree([100, 7, 0, 33], 6, seed=4)).all()


def test_mixing(spark, table, empty):
    for block in (4, 256):
        taken, draws = mixing.mix(table, block_docs=block, shards=4)
        got = rows_of(taken)
        assert len(got) == table.count()
        words = {r["doc_id"]: len((r["text"] or "").split()) for r in rows_of(table)}
        src = {r["doc_id"]: r["source"] for r in rows_of(table)}
        assert all(r["size"] == words[r["doc_id"]] and 0 <= r["taken"] <= 3 * r["size"] for r in got)
        per = {}
        for r in got:
            x = per.setdefault(src[r["doc_id"]], [0, r["target"], r["source_size"]])
            x[0] += r["taken"]
        assert sum(x[1] for x in per.values()) == pytest.approx(sum(words.values()))
        order = sorted(per, key=lambda s: (s is None, s or ""))
        want = mixing.fill_targets([per[s][2] for s in order], [1 + i % 3 for i in range(len(order))])
        assert [per[s][1] for s in order] == pytest.approx(want)
        longest = {s: max(words[i] for i in words if src[i] == s) for s in per}
        assert all(abs(x[0] - x[1]) <= longest[s] for s, x in per.items())  # documents stay whole
        assert rows_of(mixing.mix(table, block_docs=block, shards=4)[0].orderBy("doc_id")) == rows_of(taken.orderBy("doc_id"))
        times = {}
        for r in rows_of(draws):
            times[r["doc_id"]] = times.get(r["doc_id"], 0) + 1
        assert times == {r["doc_id"]: r["times"] for r in got if r["times"]}
    assert mixing.mix(empty)[0].count() == 0
    out = mixing.mixed_documents(table)
    assert out.columns == table.columns and out.count() == sum(times.values())


def test_mixing_deals_every_draw(spark, sf, tmp_path):
    rows = [(i, "w " * (1 + i % 7), "abc"[i % 3] if i % 10 else None) for i in range(600)]
    rows += [(7, "w w", "a"), (7, "w w", "b"), (7, "w w", "b"), (None, "w w w", "c"), (None, "w w w", "c"), (None, "w", None)]  # keys that repeat
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    taken, draws = mixing.mix(df, block_docs=8, shards=4)
    got = rows_of(taken)
    assert all(len(r["shards"]) == len(r["shuffle_keys"]) == r["times"] for r in got) and {s for r in got for s in r["shards"]} == {0, 1, 2, 3}
    assert any(len(set(r["shards"])) > 1 for r in got)  # copies of a document go to several shards
    assert sorted((r["shard"], r["shuffle_key"]) for r in rows_of(draws)) == sorted(x for r in got for x in zip(r["shards"], r["shuffle_keys"]))
    per_doc, runs = mixing._deal(df, block_docs=8, shards=4)
    dealt = np.zeros((4, 4), dtype=int)
    for r in rows_of(runs):
        for s in r["_shards"]:
            dealt[r["sid"], s] += 1
    assert (dealt == mixing.split_tree(dealt.sum(axis=1).tolist(), 4)).all()  # the tree's own counts
    mixing.write_mix(df, f"{tmp_path}/mix")
    files = [rows_of(spark.read.parquet(str(f))) for f in (tmp_path / "mix").glob("shard=*/*.parquet")]
    wrote = [x for f in files for x in f]
    assert all([x["shuffle_key"] for x in f] == sorted(x["shuffle_key"] for x in f) for f in files)
    want = [(r["doc_id"], k) for r in rows_of(mixing.mix(df)[0]) for k in r["shuffle_keys"]]
    assert sorted((repr(x["doc_id"]), x["shuffle_key"]) for x in wrote) == sorted((repr(a), b) for a, b in want)
    out = QUERIES["op3_mixing"](spark, sf)
    assert out.where("size(shards) * size != taken or size(shards) != size(shuffle_keys)").count() == 0 and out.where("size(shards) > 0").count() > 0


def test_mixed_documents_are_shuffled(spark):
    df = spark.createDataFrame([(i, "w " * (9 if i % 3 == 0 else 1), "abc"[i % 3]) for i in range(600)], "doc_id long, text string, source string").repartition(3)
    key_of = {(r["doc_id"], k): s for r in rows_of(mixing.mix(df)[0]) for s, k in zip(r["shards"], r["shuffle_keys"])}
    parts = [[r["doc_id"] for r in p] for p in mixing.mixed_documents(df).rdd.glom().collect()]
    rows = [x for p in parts for x in p]
    assert sorted(rows) == sorted(i for i, _ in key_of)
    pairs = [(a, b) for p in parts for a, b in zip(p, p[1:])]
    assert sum(a == b for a, b in pairs) < 0.02 * len(pairs)  # copies do not stand together
    assert sum(a % 3 != b % 3 for a, b in pairs) > 0.25 * len(pairs)  # sources are interleaved
    keys = {}
    for i, k in key_of:
        keys.setdefault(i, []).append(k)
    for p in (p for p in parts if p):  # the keys of some choice of the copies' draws rise along each partition
        last = -(2**63)
        for i in p:
            later = [k for k in keys[i] if k >= last]
            assert later
            last = min(later)


# 4 ----------------------------------------------------------------------------------------------------------------


def test_quotes(spark):
    rows = [
        (1, 0, "user", "Shall we meet?\n\nBring the plan."), (1, 1, "assistant", "Yes, gladly."), (1, 2, "user", "On Monday, A wrote:\n> shall  we MEET?\nI can't."),
        (1, 3, "assistant", "> > Shall we meet?\n> I can't.\nOh."), (1, 4, "user", "> nobody wrote this\nFine."), (1, 5, "user", None), (2, 7, "user", "> Yes, gladly.\n"), (None, 0, "user", "x"), (None, 3, None, "> x\ny"), (1, None, "user", "z"), (1, 1, "assistant", "Yes, gladly."),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("conv", F.lit("clash"))
    got = {(r["conv_id"], r["turn"]): r for r in rows_of(quotes.as_chat(quotes.link_quotes(df)))}
    pick = lambda c, t: (got[c, t]["parent_turn"], got[c, t]["linked_by"])
    assert pick(1, 0) == (None, "none") and pick(1, 1) == (0, "previous") and pick(1, 2) == (0, "quote") and pick(1, 3) == (2, "quote") and pick(1, 4) == (3, "previous")
    assert pick(2, 7) == (None, "none") and pick(None, 3) == (0, "quote") and pick(1, None) == (None, "none")
    assert got[1, 2]["text"] == "I can't." and got[1, 5]["text"] == "" and got[2, 7]["text"] == "" and got[1, 3]["n_quotes"] == 2
    assert got[1, 2]["branch"] == 2 and got[1, 4]["branch"] == 2 and got[1, 1]["branch"] == 0
    for (c, t), r in got.items():
        if r["parent_turn"] is not None:
            assert got[c, r["parent_turn"]]["position"] < r["position"]
    assert quotes.link_quotes(df.limit(0)).count() == 0 and quotes.link_quotes(df).count() == len(rows)


def test_long_conversation_in_blocks(spark):
    df = spark.createDataFrame([(1, t, "user", f"m{t}" if t != 3000 else "> m10\nback") for t in range(0, 6000, 2)], "conv_id long, turn long, role string, text string")
    got = {r["turn"]: r for r in rows_of(quotes.link_quotes(df.repartition(5)))}
    assert [got[t]["position"] for t in range(0, 6000, 2)] == list(range(3000))
    assert got[2048]["parent_turn"] == 2046 and got[3000]["parent_turn"] == 10 and got[3000]["linked_by"] == "quote"
    assert all(got[t]["branch"] == (0 if t < 3000 else 3000) for t in range(0, 6000, 2))


def pre_order(parents):
    """Positions of turns in the pre-order of the reply tree, answers in order of turn."""
    kids = {}
    for t in sorted(parents):
        kids.setdefault(parents[t], []).append(t)
    out, todo = {}, list(reversed(kids[None]))
    while todo:
        t = todo.pop()
        out[t] = len(out)
        todo += reversed(kids.get(t, []))
    return out


def test_conversations_come_in_reply_order(spark):
    """Crossing quotes, quotes across blocks, nested branches, sparse turns, against a walk of the tree."""
    rng = random.Random(9)
    rows, parents = [], {}
    for conv in (1, 2, None, 4):
        turns = sorted(rng.sample(range(-(10**12), 10**15), 120)) if conv != 4 else list(range(120))
        for i, t in enumerate(turns):
            back = rng.randrange(i) if i and rng.random() < (0.5 if conv != 2 else 1.0) else None
            rows.append((conv, t, "user", f"c{conv} t{t} says this" if back is None else f"> c{conv} t{turns[back]} says this\nc{conv} t{t} says this"))
            parents.setdefault(conv, {})[t] = turns[back] if back is not None else turns[i - 1] if i else None
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").repartition(6)
    got = {}
    for r in rows_of(quotes.link_quotes(df)):
        got.setdefault(r["conv_id"], {})[r["turn"]] = r
    for conv, tree in parents.items():
        assert {t: r["parent_turn"] for t, r in got[conv].items()} == tree
        want = pre_order(tree)
        assert {t: r["position"] for t, r in got[conv].items()} == want
        assert any(want[t] != i for i, t in enumerate(sorted(tree)))  # reply order is not the order of turns


# 5 ----------------------------------------------------------------------------------------------------------------


def brute_stats(text):
    t = text or ""
    w = [x for x in __import__("re").split(r"[\x20\x09-\x0D]+", t) if x]
    grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    n = {}
    for g in grams:
        n[g] = n.get(g, 0) + 1
    cover = {i + k for i, g in enumerate(grams) if n[g] > 1 for k in range(5)}
    lines = [x for x in t.split("\n") if x.strip(" \t\n\x0b\f\r")]
    return {"n_words": len(w), "word_chars": sum(map(len, w)), "n_symbols": sum(c in "#*$%&|<>" for c in t), "n_dup_lines": len(lines) - len(set(lines)), "n_repeat_words": len(cover)}


def test_quality_statistics(table, empty):
    more = ["a b c d e a b c d e f", "x x x x x x", "# * | a\n# * | a\n\n \n", "a b c d e", "é b c d e é b c d e"]
    df = table.unionByName(table.sparkSession.createDataFrame([(1000 + i, t, None, None, 0, "", 0, "") for i, t in enumerate(more)], DOCS))
    texts = {r["doc_id"]: r["text"] for r in rows_of(df)}
    for r in rows_of(quality_rules.statistics(df)):
        want = brute_stats(texts[r["doc_id"]])
        assert {k: r[k] for k in want} == want, texts[r["doc_id"]]
        assert r["base_failed"] == (want["n_words"] < 10 or 100 * want["n_repeat_words"] > 20 * want["n_words"])
    assert quality_rules.statistics(empty).count() == 0


def test_rules_are_learned_and_applied(spark, table):
    rng = random.Random(0)
    rows = [{f: rng.random() for f in quality_rules.FEATURES} for _ in range(400)]
    for r in rows:
        r["bad"] = r["symbol_share"] > 0.7 and r["mean_word"] <= 0.5
    rules = quality_rules.fit_rules(rows)
    assert rules and sum(any(x.holds(r) for x in rules) == r["bad"] for r in rows) >= 0.95 * len(rows)
    got = spark.createDataFrame(rows).withColumn("hit", quality_rules.rejects(rules)).collect()
    assert all(r["hit"] == any(x.holds(r.asDict()) for x in rules) for r in got)
    assert quality_rules.fit_rules([]) == [] and quality_rules.fit_rules([r for r in rows if not r["bad"]]) == []
    labels = spark.createDataFrame([(5, 1), (6, None)], "doc_id long, quality int")
    out = quality_rules.apply_quality(table, labels)
    assert out.columns == table.columns and 0 < out.count() < table.count()


# 6 ----------------------------------------------------------------------------------------------------------------


def test_ring(spark, table, empty):
    got = rows_of(hash_ring.shard_rows(table, "doc_id", "text", shards=5, vnodes=16))
    texts = {r["doc_id"]: r["text"] for r in rows_of(table)}
    by = {}
    for r in got:
        raw = (texts[r["doc_id"]] or "").encode()
        assert r["size"] == len(raw) + 1 and r["text_crc32"] == zlib.crc32(raw)
        by.setdefault(r["shard"], []).append(r["slot"])
    assert len(got) == table.count() and max(map(len, by.values())) - min(map(len, by.values())) <= 1
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    assert hash_ring.shard_rows(empty, "doc_id", "text").count() == 0


def walked(hashes, points, room):
    """shard of each row by its own walk round the ring: first those who find room where they hash to, then the others."""
    room, out, late = list(room), {}, []
    arc_of = lambda h: next((i for i, (p, _) in enumerate(points) if p >= h >> 32), 0)
    for row, (arc, _) in sorted(((r, (arc_of(h), h)) for r, h in hashes.items()), key=lambda x: x[1]):
        if room[points[arc][1]]:
            out[row] = points[arc][1]
            room[out[row]] -= 1
        else:
            late.append((row, arc))
    for row, arc in late:
        while not room[points[arc][1]]:
            arc = (arc + 1) % len(points)
        out[row] = points[arc][1]
        room[out[row]] -= 1
    return out


@pytest.mark.parametrize("slack", [0.0, 0.2])
def test_ring_against_a_walk_row_by_row(spark, slack):
    """Null, repeated and hot keys; rows are known by their size."""
    keys = [i % 40 for i in range(150)] + [None] * 60 + list(range(1000, 1200))
    df = spark.createDataFrame([(k, "x" * i) for i, k in enumerate(keys)], "doc_id long, text string").repartition(5)
    points = hash_ring.ring_points(6, 8)
    got = rows_of(hash_ring.shard_rows(df, "doc_id", "text", shards=6, vnodes=8, slack=slack))
    h = {r["n"]: r["h"] & (2**64 - 1) for r in rows_of(df.select(F.length("text").alias("n"), F.xxhash64(F.lit("ring"), F.col("doc_id")).alias("h")))}
    want = walked(h, points, hash_ring.capacities(len(keys), 6, slack))
    counts = lambda pairs: sorted((k, s) for k, s in pairs)  # noqa: E731  rows of one key are told apart by crc, not by size
    assert sorted(r["size"] - 1 for r in got) == sorted(h)
    assert counts((str(r["doc_id"]), r["shard"]) for r in got) == counts((str(keys[n]), s) for n, s in want.items())
    assert all(sum(x["shard"] == s for x in got) <= c for s, c in enumerate(hash_ring.capacities(len(keys), 6, slack)))


def test_a_new_shard_moves_few_rows(spark):
    df = spark.range(6000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"))
    at = lambda n: {r["doc_id"]: r["shard"] for r in rows_of(hash_ring.shard_rows(df, "doc_id", "text", shards=n, vnodes=64, slack=0.3))}
    four, five = at(4), at(5)
    assert sum(four[k] != five[k] for k in four) < 6000 * 0.35  # a fifth must move, a modulus would move four fifths


# 7 ----------------------------------------------------------------------------------------------------------------


def test_lines(spark, empty):
    rows = [(i, f"menu\nown {i}\n  menu \nfoot" + ("\nrare" if i < 2 else ""), "h" if i < 10 else None) for i in range(20)] + [(50, None, "h"), (51, "", "h"), (52, "menu", "other")]
    df = spark.createDataFrame(rows, "page_id long, text string, host string").withColumn("lines", F.lit(1)).withColumn("_h", F.lit(2))
    got = {r["page_id"]: r for r in rows_of(line_dedup.drop_boilerplate(df, "host", "text", 0.5, 5, keep_stats=True))}
    assert got[0]["text"] == "own 0\nrare" and got[15]["text"] == "own 15" and got[50]["text"] is None and got[51]["text"] == "" and got[52]["text"] == "menu"
    assert (got[0]["_n_lines"], got[0]["_n_dropped"]) == (5, 3) and got[50]["_n_lines"] == 0
    assert line_dedup.drop_boilerplate(df, "host", "text").columns == df.columns and line_dedup.drop_boilerplate(empty, "source", "text").count() == 0


def test_page_lines_equal_sql(spark, duck, sf):
    a = sorted(map(repr, (tuple(r) for r in QUERIES["op7_line_dedup"](spark, sf).select("page_id", "host", "n_lines", "n_dropped", "text").collect())))
    b = sorted(map(repr, duck.execute(f"select page_id, host, n_lines, n_dropped, text from ({ORACLES['op7_line_dedup']})").fetchall()))
    assert a == b


def test_dropped_page_lines_equal_sql(spark, tmp_path):
    import duckdb

    page = lambda i: "<div>Menu  of host</div>" * (i % 12 < 8) + f"<p>own {i}</p><p>half {i % 2}</p>" + "<p>seen thrice</p>" * (i % 12 < 3)
    rows = [(i, f"https://Host{i // 12}.org/{i}", page(i)) for i in range(36)] + [(90 + i, "http://small.org/x", page(0)) for i in range(4)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    duck = duckdb.connect()
    duck.execute(f"create view pages as select * from '{tmp_path}/pages.parquet/*.parquet'")
    cols = ["page_id", "host", "n_lines", "n_dropped", "text"]
    a = sorted(map(repr, (tuple(r) for r in QUERIES["op7_line_dedup"](spark, str(tmp_path)).select(*cols).collect())))
    assert a == sorted(map(repr, duck.execute(f"select {', '.join(cols)} from ({ORACLES['op7_line_dedup']})").fetchall()))
    got = {r["page_id"]: r for r in rows_of(QUERIES["op7_line_dedup"](spark, str(tmp_path)))}
    assert got[0]["n_dropped"] == 2 and "Menu" not in got[0]["text"] and "seen thrice" in got[0]["text"] and got[90]["n_dropped"] == 0


# 8 ----------------------------------------------------------------------------------------------------------------


def brute_near(texts, k, percent):
    sets = {}
    for i, t in texts.items():
        w = (t or "").encode().lower().split()
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    root = {i: i for i in texts}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(texts)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            i = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * i >= percent * (len(sets[a]) + len(sets[b]) - i):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize(("k", "percent"), [(3, 85), (5, 80)])
def test_near_duplicates(spark, table, empty, k, percent):
    rng = random.Random(k)
    base = prose(rng, 120).split()
    more = []
    for i in range(60):
        w = list(base)
        for _ in range(rng.randint(0, 6)):
            w[rng.randrange(len(w))] = prose(rng, 1)
        more.append((500 + i, " ".join(w), None, None, 0, "", 0, ""))
    df = table.unionByName(spark.createDataFrame(more, DOCS))
    want = brute_near({r["doc_id"]: r["text"] for r in rows_of(df)}, k, percent)
    for block in (16, 512):
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows_of(set_sketch.near_duplicates(df, k=k, percent=percent, block=block))}
        assert got == want
    kept = set_sketch.drop_near_duplicates(df, k=k, percent=percent)
    assert kept.columns == df.columns and {r["doc_id"] for r in rows_of(kept)} == {i for i, (_, c) in want.items() if c == i}
    assert set_sketch.near_duplicates(empty).count() == 0


def test_repeated_keys_and_clashing_columns(spark):
    """One key with two texts is one vertex, the same one in every run; a null key stays."""
    rng = random.Random(6)
    a, b = prose(rng, 80), prose(rng, 80)
    rows = [(1, a), (1, b), (2, a), (3, b), (None, a), (4, None), (5, " "), (6, a), (6, a)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"gone": F.lit(1), "GONE_": F.lit(2), "th": F.lit(3)})
    runs = []
    for n in (1, 4):
        runs.append(sorted((repr(r["doc_id"]), r["n_shingles"], repr(r["component_id"]), r["kept"]) for r in rows_of(set_sketch.near_duplicates(df.repartition(n, "text")))))
    assert runs[0] == runs[1]
    kept = set_sketch.drop_near_duplicates(df)
    ids = {r["doc_id"] for r in rows_of(kept)}
    assert kept.columns == df.columns and {1, None, 4, 5} <= ids and 6 not in ids


def test_sketches_merge_and_estimate():
    rng = np.random.default_rng(1)
    x = rng.integers(0, 2**63, 3000).astype(np.uint64)
    a, b = x[:2000], x[500:2500]
    m = 1024
    ra, rb = set_sketch.registers(a, m), set_sketch.registers(b, m)
    assert (np.maximum(ra, rb) == set_sketch.registers(np.union1d(a, b), m)).all()
    got = set_sketch.estimate(ra[None], rb[None], np.array([2000.0]), np.array([2000.0]))[0]
    assert abs(got - 1500 / 2500) < 0.06
    assert 1 - (1 - 0.85**6) ** set_sketch.bands_for(0.85) > 1 - 1e-6


# 9 ----------------------------------------------------------------------------------------------------------------


def test_packing(table, empty):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_tokenizer())
    want = {r["doc_id"]: [*tok.encode(r["text"] or "", add_special_tokens=False).ids, 1] for r in rows_of(table)}
    got = rows_of(packing.pack(table, with_ids=True))
    seqs, docs = {}, {}
    for r in got:
        assert r["length"] == len(r["ids"]) and r["ids_crc32"] == zlib.crc32(np.array(r["ids"], dtype="<u4").tobytes()) and r["doc_tokens"] == len(want[r["doc_id"]])
        seqs.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
        docs.setdefault(r["doc_id"], []).append((r["start"], r["ids"]))
    assert {d: [i for _, ids in sorted(p) for i in ids] for d, p in docs.items()} == want
    for p in seqs.values():
        at = 0
        for o, n in sorted(p):
            assert o == at
            at += n
        assert at <= 2048
    assert packing.pack(empty).count() == 0


def test_words_give_the_tokenizers_ids():
    ids = packing.WordIds(packing.default_tokenizer(), words=50)
    odd = ["<|endoftext|> a<|startoftext|>, don't. it's,  x ,.a,, É́. 12,3.4% ﬁ k, ß.İ,", "", "a.b,c's", "<|endoftext|>,", "naïve FAÇADE ªº µ Ÿ ÿ", "Σας ΣΑΣ, 東京. 🙂!  x", "''s 's", "é, é"]
    odd += [prose(random.Random(i), 50).title() + ".,;" for i in range(30)]
    got = [x.tolist() for x in ids(odd)]
    assert got == [[*ids.tok.encode(t or "", add_special_tokens=False).ids, 1] for t in odd]
    assert [x.tolist() for x in ids(odd, chunk_bytes=64)] == got


def test_packing_refuses_a_token_without_id():
    letters = packing._Letters(packing.default_tokenizer())
    letters.table = np.full_like(letters.table, packing._NO_ID)
    with pytest.raises(ValueError, match="does not list"):
        letters(["word"])


def test_differencing_is_near_equal():
    rng = random.Random(2)
    sizes = [rng.randint(1, 512) for _ in range(400)]
    for n in (1, 2, 7, 40):
        parts = packing.difference(sizes, n)
        assert sorted(i for p in parts for i in p) == list(range(400)) and len(parts) == n
        sums = [sum(sizes[i] for i in p) for p in parts]
        assert max(sums) - min(sums) <= 40
    assert packing.difference([], 3) == [] and packing.windows_of([2048, 2048, 1]) != []
    w = packing.windows_of([1500, 1500, 1500])
    assert len(w) == 3 and all(sum([1500] * len(p)) <= 2048 for p in w)


# 10 ---------------------------------------------------------------------------------------------------------------


def brute_removed(texts, length):
    seen, out = set(), {}
    for d in sorted(texts):
        raw = (texts[d] or "").encode()
        cover = bytearray(len(raw))
        for i in range(len(raw) - length + 1):
            g = raw[i : i + length]
            if g in seen:
                cover[i : i + length] = b"\1" * length
            seen.add(g)
        rest = bytes(x for x, c in zip(raw, cover, strict=True) if not c)
        runs = sum(1 for i in range(len(cover)) if cover[i] and (i == 0 or not cover[i - 1]))
        out[d] = (len(raw), sum(cover), runs, hashlib.sha256(rest).hexdigest())
    return out


def test_repeated_passages(spark, table, empty):
    rng = random.Random(9)
    shared = prose(rng, 30)
    more = [(600 + i, prose(rng, 20)[: rng.randint(0, 60)] + shared[rng.randint(0, 30) :] + prose(rng, 15) + ("ab" * 120 if i % 5 == 0 else ""), None, None, 0, "", 0, "") for i in range(40)]
    df = table.unionByName(spark.createDataFrame(more, DOCS)).repartition(4)
    want = brute_removed({r["doc_id"]: r["text"] for r in rows_of(df)}, 100)
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in rows_of(suffix_dedup.remove_repeats(df))}
    assert got == want and sum(w[1] for w in want.values()) > 1000
    ids = df.select(F.col("doc_id").alias("id"), "text")
    small = suffix_dedup.repeated_spans(ids, batch=500).groupBy("doc").agg(F.count("*")).count()
    cover = lambda s: {(r["doc"], b) for r in rows_of(s) for b in range(r["lo"], r["hi"])}
    cut = suffix_dedup.repeated_spans(ids, batch=500)  # groups cut into parts, which meet by the digests of their first windows
    assert small and cover(cut) == cover(suffix_dedup.repeated_spans(ids)) == cover(suffix_dedup.repeated_spans(ids, batch=5000))
    assert suffix_dedup.remove_repeats(empty).count() == 0


def test_rows_that_repeat_a_key_are_one_document(spark):
    t = prose(random.Random(4), 60)
    df = spark.createDataFrame([(1, t), (1, t), (2, t), (None, t)], "doc_id long, text string")
    got = sorted((r["doc_id"] or -1, r["n_removed"]) for r in rows_of(suffix_dedup.remove_repeats(df)))
    assert got == [(-1, 0), (1, 0), (1, 0), (2, len(t.encode()))]


def test_two_stage_sort_orders_suffixes():
    rng = random.Random(6)
    for alphabet in ("ab", "abc", "a", "abcdefgh"):
        strings = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 60))).encode() for _ in range(30)]
        text, starts = suffix_sort.joined(strings)
        order = suffix_sort.suffix_array(text, 30)
        assert sorted(order.tolist()) == list(range(len(text)))
        owner = np.searchsorted(starts, order, side="right") - 1
        suffixes = [strings[o][p - starts[o] :] for o, p in zip(owner, order, strict=True)]
        assert [s[:30] for s in suffixes] == sorted(s[:30] for s in suffixes)
        same = suffix_sort.common_prefixes(text, order, 8)
        assert all(bool(x) == (len(a) >= 8 and a[:8] == b[:8]) for a, b, x in zip(suffixes, suffixes[1:], same[1:], strict=False))


# pipeline ---------------------------------------------------------------------------------------------------------


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    cols, stages = docs.columns, []
    for name, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, sf)
        stages.append((name, docs.count(), docs.columns))
        docs = spark.createDataFrame(docs.collect(), docs.schema)
    assert [s[0] for s in stages] == ["quality", "lines", "near_dedup", "mixing", "packing"]
    assert all(s[2] == cols for s in stages[:-1]) and "sequence_id" in stages[-1][2]
    assert stages[0][1] < 200 and stages[1][1] == stages[0][1] and stages[2][1] <= stages[1][1]
    assert json.dumps([s[:2] for s in stages]) and not math.isnan(stages[-1][1])


def features(text):
    """What learned conditions test, from the text alone."""
    t, w = text or "", [x for x in __import__("re").split(r"[\x20\x09-\x0D]+", text or "") if x]
    b = brute_stats(text)
    share = lambda x, y: x / max(y, 1)
    letters = sum(c.isalpha() for c in t)
    return b | {
        "mean_word": share(b["word_chars"], len(w)), "symbol_share": share(b["n_symbols"], b["word_chars"]), "dup_line_share": share(b["n_dup_lines"], len(t.split("\n"))),
        "repeat_share": share(b["n_repeat_words"], len(w)), "distinct_share": share(len(set(w)), len(w)), "letter_share": share(letters, b["word_chars"]),
    }


def test_pipeline_against_brute_force(spark, sf, tmp_path):
    """Every stage on odd rows (nulls, blanks, ties, repeats, a very long text, clashing columns) and given ones."""
    import corpus_pipeline
    from tokenizers import Tokenizer

    rng = random.Random(12)
    given = [(r["doc_id"], r["text"], r["source"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    menu = "Home and contact and more of the same words in a row today"
    odd = [(10_000 + i, prose(rng, 60) + f"\n{menu}\n" + prose(rng, 30), "menus") for i in range(12)]
    odd += [(20_000, None, None), (20_001, " \n\t", None), (20_002, prose(rng, 20_000), "long"), (20_003, odd[0][1], "menus"), (20_004, odd[0][1], None), (None, prose(rng, 50), "menus")]
    rows = [(i, t, "xx", s, len(t or ""), "r", 1, "g", 2.5) for i, t, s in given + odd]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, _row string, _salt int, gone string, n double").repartition(4)
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    step = dict(corpus_pipeline.STAGES)
    known = lambda df: sorted((repr(r["doc_id"]), repr(r["text"]), repr(r["source"])) for r in df.collect())
    # quality
    rules = quality_rules.learn(docs, labels)
    keeps = lambda t: (f := features(t)) and f["n_words"] >= 10 and 100 * f["n_repeat_words"] <= 20 * f["n_words"] and not any(r.holds(f) for r in rules)
    now = [(i, t, s) for i, t, s in given + odd if keeps(t)]
    out = step["quality"](spark, docs, str(tmp_path))
    assert out.columns == docs.columns and known(out) == sorted(tuple(map(repr, x)) for x in now) and len(now) < len(rows)
    # lines
    pages, holds = {}, {}
    strip = lambda x: x.strip(" \t\n\x0b\f\r")
    for _, t, s in now:
        pages[s] = pages.get(s, 0) + 1
        for x in {strip(x) for x in t.split("\n")} - {""}:
            holds[s, x] = holds.get((s, x), 0) + 1
    low = {k for k, n in holds.items() if n >= 5 and n > 0.08 * pages[k[0]]}
    now = [(i, "\n".join(x for x in t.split("\n") if (s, strip(x)) not in low), s) for i, t, s in now]
    assert ("menus", menu) in low
    out = step["lines"](spark, spark.createDataFrame(out.collect(), docs.schema), sf)
    assert out.columns == docs.columns and known(out) == sorted(tuple(map(repr, x)) for x in now)
    assert out.where("n_chars != length(text)").count() == 0
    # near-dedup: one of each group stays, and a row without a key does
    near = brute_near({i: t for i, t, _ in now if i is not None}, 5, 80)
    now = [(i, t, s) for i, t, s in now if i is None or near[i][1] == i]
    out = step["near_dedup"](spark, spark.createDataFrame(out.collect(), docs.schema), sf)
    assert out.columns == docs.columns and known(out) == sorted(tuple(map(repr, x)) for x in now)
    # mixing: whole copies of what was kept, three at most, near the targets
    words = lambda t: len([x for x in __import__("re").split(r"[\x20\x09-\x0D]+", t) if x])
    kept = spark.createDataFrame(out.collect(), docs.schema)
    mixed = step["mixing"](spark, kept, sf)
    copies = known(mixed)
    times = {x: copies.count(x) for x in set(copies)}
    assert mixed.columns == docs.columns and set(times) <= {tuple(map(repr, x)) for x in now} and max(times.values()) <= 3
    order = sorted({s for *_, s in now}, key=lambda s: (s is None, s or ""))
    size = {s: sum(words(t) for _, t, x in now if x == s) for s in order}
    for s, target in zip(order, mixing.fill_targets([size[s] for s in order], [1 + k % 3 for k in range(len(order))]), strict=True):
        got = sum(words(t) * times.get((repr(i), repr(t), repr(x)), 0) for i, t, x in now if x == s)
        assert abs(got - target) <= max(words(t) for _, t, x in now if x == s)  # documents stay whole
    # packing
    tok = Tokenizer.from_file(packing.default_tokenizer())
    packed = rows_of(step["packing"](spark, spark.createDataFrame(mixed.collect(), docs.schema), sf))
    total = {}
    for r in rows_of(mixed):
        total[r["doc_id"]] = total.get(r["doc_id"], 0) + len(tok.encode(r["text"], add_special_tokens=False).ids) + 1
    got = {}
    for r in packed:
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + r["length"]
    assert got == total
    # an empty table goes through every stage
    none = docs.limit(0)
    for name, f in corpus_pipeline.STAGES[:-1]:
        none = spark.createDataFrame(f(spark, none, str(tmp_path)).collect(), docs.schema)
        assert none.count() == 0, name
    assert step["packing"](spark, none, sf).count() == 0
