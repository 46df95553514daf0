"""Operators against brute force on small fixtures, and their edge cases."""

import re
import textwrap

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from pagesort.llm import html_text, language, licenses, mixing, near_duplicates, nearest, pieces, pii, quality_rules, substrings

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, __w string"


def docs(spark, texts, source=None):
    return spark.createDataFrame([(i, t, "en", source[i] if source else "s", len(t or ""), "x") for i, t in enumerate(texts)], SCHEMA)


EDGE = [None, "", " \n\t ", "a", "a b", "A B", "x " * 40, "x " * 40, "q" * 5000, "l1\nl1\nl2"]


@pytest.mark.parametrize("texts", [[], EDGE, [None]])
def test_edges_do_not_crash(spark, texts):
    d = docs(spark, texts).withColumns({"score": F.lit("s"), "n_tokens": F.lit(1), "__kept": F.lit(2), "__s": F.lit(3), "m": F.create_map(F.lit("a"), F.lit(1))})
    rules = quality_rules.learn(d, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert quality_rules.judge(d, rules, keep=["doc_id"]).count() == len(texts)
    assert mixing.mix(d).columns == d.columns and mixing.mix(d).count() >= 0
    assert pii.redact(d, pii.fit(d)).count() == len(texts)
    assert licenses.scan(d).count() == len(texts)
    assert substrings.clean(d).count() == len(texts) and substrings.clean(d).select("m", "__w", "__kept").count() == len(texts)
    assert near_duplicates.classes(d).count() == len(texts)
    assert language.predict(d, language.learn(d)).count() == len(texts)
    assert pieces.encode(d, pieces.Pieces.load()).where("round_trip").count() == len(texts)


def test_statistics(spark):
    d = docs(spark, ["a b c a b c d", "#x $y\n#x $y\nz", None])
    s = [r.s for r in quality_rules.statistics(d, "text", ["doc_id"]).orderBy("doc_id").select(F.col("__s").alias("s")).collect()]
    assert (s[0].n_words, s[0].word_chars, s[0].n_repeat_words) == (7, 7, 6)
    assert (s[1].n_symbols, s[1].n_dup_lines, s[1].n_words) == (4, 1, 5)
    assert (s[2].n_words, s[2].word_chars) == (0, 0)


def test_covering_against_plain_enumeration():
    """Each rule: no other conjunction of its length grown so has more gain at its first literal; kept rules cover as they say."""
    rng = np.random.default_rng(2)
    rows = []
    for i in range(600):
        x, y, z = rng.random(3).round(2).tolist()
        rows.append((0 if x > 0.7 and y <= 0.4 or z > 0.95 else 1, i % 3 == 0, [x, y, z]))
    cuts = [sorted({round(k / 20, 2) for k in range(1, 20)})] * 3
    rules = quality_rules.cover(rows, cuts, ["x", "y", "z"]).rules
    at = {"x": 0, "y": 1, "z": 2}
    left = list(rows)
    assert rules
    for r in rules:
        inside = lambda v, r=r: all((v[at[t.feature]] > t.threshold) == t.above for t in r.literals)
        bad, good = (sum(1 for y, _, v in left if inside(v) and y == k) for k in (0, 1))
        assert (bad + good, bad / (bad + good)) == (r.covered, pytest.approx(r.precision)) and r.precision >= 0.9
        left = [x for x in left if not inside(x[2])]
    caught = sum(y == 0 for y, _, _ in rows) - sum(y == 0 for y, _, _ in left)
    assert caught >= 0.9 * sum(y == 0 for y, _, _ in rows) and sum(y == 1 for y, _, _ in rows) - sum(y == 1 for y, _, _ in left) <= 0.05 * len(rows)
    # the first literal of the first rule has the largest gain of all
    grow = [(y, v) for y, held, v in rows if not held]
    p0, n0 = sum(y == 0 for y, _ in grow), len(grow)

    def gain(j, c, above):
        p = sum(1 for y, v in grow if (v[j] > c) == above and y == 0)
        q = sum(1 for y, v in grow if (v[j] > c) == above and y == 1)
        return p * (np.log2((p + 0.5) / (p + q + 1)) - np.log2((p0 + 0.5) / (n0 + 1))) if p >= 5 else -1

    best = max(((j, c, a) for j in range(3) for c in cuts[j] for a in (True, False)), key=lambda x: gain(*x))
    first = rules[0].literals[0]
    assert (at[first.feature], first.above) == (best[0], best[2]) and abs(first.threshold - best[1]) <= 0.05


def test_rules_are_learned(spark):
    good, bad = "word " * 3 + " ".join(f"w{i}" for i in range(80)), " ".join(f"w{i}#" for i in range(80))
    d = docs(spark, [good + f" {i}" if i % 2 else bad + f" {i}" for i in range(80)])
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(80)], "doc_id long, quality int, toxic int")
    kept = {r.doc_id for r in quality_rules.apply(d, quality_rules.learn(d, labels)).collect()}
    assert kept == {i for i in range(80) if i % 2}


def test_targets():
    t = mixing.targets({"a": 10.0, "b": 100.0, None: 100.0})
    assert t["a"] == 20 and t["b"] == pytest.approx(295 * 2 / 3) and t[None] == pytest.approx(295 / 3)


def test_splitting_tree_is_exact(spark, monkeypatch):
    c = mixing.splitting_tree([7, 0, 30], 5, 1)
    assert c.sum(axis=0).tolist() == [7, 0, 30] and set(c.sum(axis=1)) <= {7, 8}
    # the distributed tree is the same one, wherever it is cut
    monkeypatch.setattr(mixing, "TOP_NODES", 3)
    c = mixing.splitting_tree([70, 0, 301], 23, 4)
    rows = {(r["__src"], r.shard): r.n for r in mixing.shard_counts(spark, ["a", "b", "c"], [70, 0, 301], 23, 4).collect()}
    assert rows == {(s, h): c[h, i] for i, s in enumerate("abc") for h in range(23)}


def test_shards_take_disjoint_blocks_as_the_tree_says(spark, monkeypatch):
    """Whole blocks in the shards against the tree's counts, each block once a copy, and a partition for each shard."""
    monkeypatch.setattr(mixing, "BLOCK_DOCS", 2)
    d = docs(spark, [f"t{i} word" for i in range(400)], [f"s{i % 3}" for i in range(400)])
    small = mixing._sized(d, "source", "text", ["doc_id", "text"], ["doc_id"])
    got = mixing.plan(small, shards=8, seed=7).withColumn("block", F.xxhash64("__key")).collect()
    assert all(len(set(r["__shards"])) <= len(r["__shards"]) <= 2 for r in got)
    held = [0] * 8
    for r in got:
        for h in r["__shards"]:
            held[h] += r["__size"]
    assert max(held) <= 1.35 * min(held) and sum(held) == sum(r["__size"] * len(r["__shards"]) for r in got)
    mixed = mixing.mix(d, shards=8)
    sizes = mixed.groupBy(F.spark_partition_id().alias("p")).agg(F.sum(F.size(F.split("text", " "))).alias("n")).collect()
    assert sorted(r.n for r in sizes) == sorted(held)


def test_mix_is_bounded_and_repeatable(spark):
    d = docs(spark, [f"t{i} " * (i % 9 + 1) for i in range(60)], [None if i % 7 == 0 else f"s{i % 3}" for i in range(60)])
    a, b = (sorted(r.doc_id for r in mixing.mix(x).collect()) for x in (d, d.repartition(3)))
    assert a == b and max(a.count(i) for i in a) <= 2


def test_personal_data(spark):
    d = docs(spark, ["mail a.b@x.org, a@b.com_x@y.org 1.2.3.4 300.1.1.1 +1 (017) 555-7713", "card 4111 1111 1111 1111 or 4111 1111 1111 1112"])
    m = pii.fit(d)
    r = pii.detect(d, m).orderBy("doc_id").select(pii._listed(F.filter("__found", lambda x: ~x["added"])).alias("s")).collect()
    assert r[0].s == "email:5:14,email:16:23,email:23:31,ip:32:39,phone:50:67"
    assert r[1].s == "card:5:24"
    assert pii.redact(d, m).where("doc_id = 0").first().text == "mail [EMAIL], [EMAIL][EMAIL] [IP] 300.1.1.1 [PHONE]"


def test_license_containment_is_exact(spark):
    temp = [("t", "a b c d e"), ("u", "x y")]
    rows = ["a b c d", "a b c", "x y z", "e d c b a q", "y"]
    b = spark.createDataFrame([(i, r.split()) for i, r in enumerate(rows)], "i int, __tokens array<string>")
    got = {(r.i, r.label) for r in licenses.containment_join(b, temp).collect()}
    assert got == {(0, "t"), (2, "u"), (3, "t")}


def test_license_keeps_every_notice(spark):
    apache, filler = "Licensed under the Apache License, Version 2.0.", "und so weiter " * 200
    texts = [f"{apache} All rights reserved.", f"{apache} {filler} Licensed under CC BY-NC 4.0 {filler} {dict(licenses.TEMPLATES)['mit']}", "licensed under cc by-nc 4.0", "licensed under cc by-nc 4.0 or licensed under cc by-sa 4.0"]
    got = {r.doc_id: r.more for r in licenses.scan(docs(spark, texts).drop("__w")).select("doc_id", F.sort_array("__more").alias("more")).collect()}
    assert got == {0: ["apache-2.0", "reserved"], 1: ["apache-2.0", "cc-by-nc", "mit"], 2: ["cc-by-nc"], 3: ["cc-by-nc", "cc-by-sa"]}


def test_license_notices_cross_lines(spark):
    own, filler = dict(licenses.TEMPLATES), ["und so weiter"] * 65
    wrapped = {label: textwrap.fill(text.capitalize(), 72 if len(text) > 72 else len(text) // 2 + 5) for label, text in own.items()}
    assert all("\n" in t for t in wrapped.values())
    texts = [*wrapped.values(), *("\n".join([*filler[: n // 3], wrapped["bsd"], *filler]) for n in (90, 150, 186, 192))]
    got = {r.doc_id: r.more for r in licenses.scan(docs(spark, texts).drop("__w")).select("doc_id", F.sort_array("__more").alias("more")).collect()}
    assert got == {i: [label] for i, label in enumerate([*own, *["bsd"] * 4])}


def test_round_trip_is_of_the_decoded_text(spark):
    p, texts = pieces.Pieces.load(), ["a▁b", "▁", "a b", " a  b ", "a▁b a▁b", "", "☃ b"]
    piece = {i: s for s, i, _ in p.rows}
    got = pieces.encode(docs(spark, texts).drop("__w"), p).collect()
    assert {r.doc_id: r.round_trip for r in got} == {r.doc_id: pieces.decode_ids(r.ids, piece, p.byte0) == texts[r.doc_id] for r in got}
    assert {r.doc_id for r in got if not r.round_trip} == {0, 1, 4}


def test_pipeline_stages_read_parquet(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(corpus_pipeline, "STAGES", [(n, lambda s, d, _: seen.append(d.inputFiles()) or d) for n in ("one", "two", "three")])
    small = "/root/testdata/sf0.001"
    out = corpus_pipeline.run(spark, small)
    assert sorted(out.collect()) == sorted(spark.read.parquet(f"{small}/documents.parquet").collect())
    assert all(f.endswith(".parquet") and f"/{n}/" in f for n, files in zip(("one", "two"), seen[1:], strict=True) for f in files) and all(seen)


def brute_windows(texts, width):
    words = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    seen = {}
    for w in words:
        for i in range(len(w) - width + 1):
            seen[tuple(w[i : i + width])] = seen.get(tuple(w[i : i + width]), 0) + 1
    out = []
    for w in words:
        gone = {j for i in range(len(w) - width + 1) if seen[tuple(w[i : i + width])] > 1 for j in range(i, i + width)}
        out.append([x for j, x in enumerate(w) if j not in gone])
    return out


def test_repeated_windows(spark):
    share = " ".join(f"p{i}" for i in range(50))
    texts = [f"a b {share} c", f"{share} z", "x " * 80, None, "k " * 34, share[:100]]
    got = [r["__kept"] for r in substrings.clean(docs(spark, texts), bits=20).orderBy("doc_id").collect()]
    assert got == brute_windows(texts, 35)


def test_near_duplicates(spark):
    base = [f"w{i}" for i in range(60)]
    near = base[:30] + ["zzz"] + base[31:]
    d = docs(spark, [" ".join(base), " ".join(near), " ".join(base).upper(), "other words here", None, "one", "ONE"])
    got = {r.doc_id: r.least for r in near_duplicates.classes(d, width=2).collect()}
    assert got == {0: 0, 1: 0, 2: 0, 3: 3, 4: 4, 5: 5, 6: 5}
    assert sorted(r.doc_id for r in near_duplicates.deduplicate(d, width=2).collect()) == [0, 3, 4, 5]


def test_nearest(spark, monkeypatch):
    """Recall comes through the codes: a tenth of the index is scored exactly, and random look-up tables lose the answers."""
    rng = np.random.default_rng(0)
    v = rng.normal(size=(1500, 16))
    rows = [(i, [float(x) for x in v[i]]) for i in range(1500)] + [(1500, None), (1501, [0.0] * 16), (1502, [float("nan")] * 16), (1503, [1.0])]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    monkeypatch.setattr(nearest, "INDEX_BLOCK", 400)  # several blocks

    def recall(metric, **kw):
        s = {"ip": v @ v.T, "cosine": (v @ v.T) / np.outer(np.linalg.norm(v, axis=1), np.linalg.norm(v, axis=1)), "l2": -((v[:, None] - v[None]) ** 2).sum(2)}[metric]
        got = nearest.search(d, F.col("vec_id") % 50 == 0, k=10, metric=metric, **kw).collect()
        assert len(got) == 300 and all(abs(r.score - s[r.query_id, r.vec_id]) < 1e-9 for r in got)
        np.fill_diagonal(s, -np.inf)
        return sum(r.vec_id in set(np.argsort(-s[r.query_id])[:10].tolist()) for r in got) / 300

    assert all(recall(m) >= 0.9 for m in ("ip", "cosine", "l2"))
    monkeypatch.setattr(nearest.Codebooks, "tables", lambda self, q: np.random.default_rng(1).normal(size=(len(q), *self.books.shape[:2])))
    assert recall("ip") < 0.6


@pytest.mark.parametrize("kind", ["offset", "long", "wide"])
def test_nearest_on_other_rows(spark, kind):
    """An offset that all vectors share, a few vectors that are much longer than the rest, and more dimensions than the codes can hold."""
    rng = np.random.default_rng(3)
    v = rng.normal(size=(2000, 256 if kind == "wide" else 32))
    if kind == "offset":
        v = 0.01 * v + 1000
    elif kind == "long":
        v *= 0.01
        v[rng.permutation(2000)[:40]] *= 1e5
    d = spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, embedding array<double>")
    got = nearest.search(d, F.col("vec_id") % 20 == 0, sample=500 if kind == "long" else nearest.TRAINING_VECTORS).collect()
    s = v @ v.T
    np.fill_diagonal(s, -np.inf)
    assert len(got) == 2000 and sum(r.vec_id in set(np.argsort(-s[r.query_id])[:20].tolist()) for r in got) >= 0.95 * 2000


def test_rests_keep_the_shortlist_short(spark, monkeypatch):
    """Of vectors that the codes describe badly many go on inside the task, but a block sends on no more for a larger index."""
    v = np.random.default_rng(8).normal(size=(6000, 48))
    d = spark.createDataFrame([(i, x) for i, x in enumerate(v.tolist())], "vec_id long, embedding array<double>")
    book = nearest.Codebooks.train(v[:600], books=4, words=16)
    s = v @ v.T
    np.fill_diagonal(s, -np.inf)
    kept, measure = [], nearest._measure
    monkeypatch.setattr(nearest, "_measure", lambda *a: kept.append(measure(*a)) or kept[-1])
    found = nearest.search(d, F.col("vec_id") % 100 == 0, books=book, shortlist=50).collect()
    assert len(found) == 1200 and sum(r.vec_id in set(np.argsort(-s[r.query_id])[:20].tolist()) for r in found) >= 0.95 * 1200
    codes, length = book.encode(v)
    step, steps = book.steps(book.rest(v, codes))
    near = (book.decode(codes) + steps * step[:, None]) * length[:, None] + book.centre
    assert np.abs(near - v).max() < 0.05
    first, short = kept[0]
    assert first > 10 * 50 and short <= 50


def test_equal_vectors_and_few_rows(spark):
    rows = [(i, [1.0, 2.0]) for i in range(30)] + [(100, [3.0, 0.0]), (101, [0.0, -1.0])]
    got = nearest.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), F.col("vec_id").isin(0, 100), k=3).orderBy("query_id", "rank").collect()
    assert [(r.query_id, r.vec_id, r.score) for r in got] == [(0, 1, 5.0), (0, 2, 5.0), (0, 3, 5.0), (100, 0, 3.0), (100, 1, 3.0), (100, 2, 3.0)]
    assert nearest.search(spark.createDataFrame(rows[:1], "vec_id long, embedding array<double>"), F.lit(True), k=3).count() == 0


def test_pieces_give_the_librarys_ids():
    import sentencepiece

    m, p = sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL), pieces.Pieces.load()
    rank = {x: k for k, (x, _, _) in enumerate(sorted(p.rows, key=lambda r: (-r[2], r[1])))}
    ident = {x: i for x, i, _ in p.rows}
    for t in ("Hello  world\n\nfoo", "ünïcödé 😀 中文", " lead", "z" * 200):
        assert [i for w in re.findall(p.pattern, "▁" + t.replace(" ", "▁")) for i in pieces.merge_word(w, rank, ident, p.byte0)] == m.encode(t)


def test_unigram_fold_is_viterbi(spark):
    u = pieces.Pieces((("a", 1, -2.0), ("b", 2, -2.0), ("ab", 3, -2.5), ("abc", 4, -9.0), ("c", 5, -1.0)), None, "unigram")
    assert {r.word: r.ids for r in pieces.segment(spark.createDataFrame([("abc",), ("aba",)], "word string"), u).collect()} == {"abc": [3, 5], "aba": [3, 1]}


def test_unigram_texts_end_to_end(spark):
    """Whole texts through the lattice, against the best of all segmentations of each word."""
    import functools

    rng = np.random.default_rng(5)
    table = {f: float(-1 - 3 * rng.random()) for f in ["▁", "a", "b", "c", "▁a", "▁b", "ab", "bc", "ca", "abc", "▁ab", "cab", "bb"]}
    u = pieces.Pieces(tuple((p, i + 3, s) for i, (p, s) in enumerate(table.items())), None, "unigram")
    ident = {p: i for p, i, _ in u.rows}

    def best(word):
        @functools.cache
        def upto(e):
            return 0.0 if e == 0 else max([upto(e - 1) + u.lowest] + [upto(s) + table[word[s:e]] for s in range(e) if word[s:e] in table])

        return upto(len(word))

    texts = [" ".join("".join(rng.choice(list("abc"), int(rng.integers(1, 9)))) for _ in range(12)) for _ in range(20)] + ["abcx" + "abc" * 40, "x", None, ""]
    got = {r.doc_id: r for r in pieces.encode(docs(spark, texts), u).collect()}
    score = {i: table[p] for p, i in ident.items()}
    for i, t in enumerate(texts):
        words = re.findall(u.pattern, "▁" + t.replace(" ", "▁")) if t else []
        assert sum(score.get(x, u.lowest) for x in got[i].ids) == pytest.approx(sum(map(best, words)))
        assert got[i].round_trip == ("x" not in (t or ""))


def test_every_text_decodes_to_itself(spark):
    """Encoding, then decoding: each text whole; long words, blanks, line ends, bytes outside the table, chunks of few texts."""
    p = pieces.Pieces.load()
    texts = [None, "", " ", "a", " a  b ", "line\n\nline", "z" * 300, "ünïcödé 😀 中文 \u0000", "x " * 500, "\t", "e\u0301", "🏳️‍🌈" * 30]
    d = docs(spark, texts).withColumn("ids", F.lit("clash"))
    got = pieces.decode(pieces.encode(d, p), p, out="again").collect()
    assert {r.doc_id: r.again for r in got} == {i: t or "" for i, t in enumerate(texts)} and all(r.round_trip for r in got)


def test_main_text_parses_broken_pages():
    nodes, blocks = html_text.parse("<nav><a href=/x>Menu</a></nav><article><h1>T &amp; U</h1><p>one<p><b>two<br>x<p>three</article><footer>f</footer><script>var a='</p>'</script>")
    keep = html_text.decode(nodes, html_text.BoostedTrees().log_odds(html_text.measure(nodes, blocks)).tolist())
    assert [t for i, t in blocks if keep[i]] == ["T & U", "one", "two x", "three"]


def test_mixture():

    seg = np.array([[-10.0, -200.0]] * 10 + [[-200.0, -10.0]] * 5)
    chosen, pi = language.proportions(seg)
    assert chosen == [0, 1] and pi[0] == pytest.approx(2 / 3, abs=0.01)
    assert language.judge("123 456", ["en"], np.zeros((1 << language.BITS, 1), np.float32))[0] == "und"


def test_shingles_by_hand():
    s = near_duplicates.shingle_sets(pa.array(["a b a b", None, "A", "a"]), 2)
    assert [len(x) for x in s] == [2, 0, 1, 1] and (s[2] == s[3]).all()


def _brute_classes(texts, width, percent=80):
    """{id: least id of its class} by comparing all pairs."""
    sets = {}
    for i, t in texts.items():
        w = t.lower().split()
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} or ({tuple(w)} if w else set())
    comp = {i: i for i in texts}

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            p, q = sets[a], sets[b]
            if p and q and 100 * len(p & q) >= percent * len(p | q):
                u, v = sorted((root(a), root(b)))
                comp[v] = u
    return {i: root(i) for i in ids}


def test_near_copies_around_the_threshold(spark, monkeypatch):
    """One large group whose members are close to the threshold, in blocks of few members, against all pairs."""
    rng = np.random.default_rng(3)
    base = [f"w{i}" for i in range(100)]
    texts = {}
    for i in range(260):
        w = list(base)
        for p in rng.choice(100, int(rng.integers(0, 9)), replace=False):
            w[p] = f"x{rng.integers(1 << 30)}"
        texts[i] = " ".join(w)
    want = _brute_classes(texts, 2)
    assert 2 < len(set(want.values())) < 260
    monkeypatch.setattr(near_duplicates, "FOLLOWERS", 16)
    monkeypatch.setattr(near_duplicates, "BLOCK_MEMBERS", 16)
    d = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r.doc_id: r.least for r in near_duplicates.classes(d, width=2).collect()} == want


def test_near_duplicates_with_null_ids(spark):
    """A class is named by its smallest id that isn't null; classes whose ids are all null stay apart."""
    d = spark.createDataFrame([(None, "a b c d"), (5, "a b c d"), (None, "p q r s"), (None, "p q r s"), (None, "k l m n"), (None, None)], "doc_id long, text string")
    got = sorted((r.doc_id or -1, r.least or -1, r.n) for r in near_duplicates.classes(d, width=2).collect())
    assert got == [(-1, -1, 0), (-1, -1, 3), (-1, -1, 3), (-1, -1, 3), (-1, 5, 3), (5, 5, 3)]
    kept = near_duplicates.deduplicate(d, width=2).collect()
    assert sorted((r.doc_id or -1, r.text or "") for r in kept) == [(-1, ""), (-1, "k l m n"), (-1, "p q r s"), (5, "a b c d")]


def test_numbers_of_scanned_texts_are_written_once(spark, tmp_path, monkeypatch):
    """A scan of files is cut again for its texts, in several chunks a task; any other input is cut once; both give the same."""
    texts = [f"word{i % 7} other{i % 11} \u4e2d\u6587 {'x' * (i % 90)}" for i in range(400)] + ["", None, "a\u2581b", "\n\n"]
    plain = docs(spark, texts).select("doc_id", "text")
    plain.repartition(3).write.parquet(f"{tmp_path}/d")
    scanned = spark.read.parquet(f"{tmp_path}/d")
    folders = []
    monkeypatch.setattr(pieces, "shared_folder", lambda s: folders.append(f"{tmp_path}/{len(folders)}") or folders[-1])
    monkeypatch.setattr(pieces, "CHUNK_BYTES", 1_000)
    p = pieces.Pieces.load()
    got = [sorted(map(tuple, pieces.encode(x, p).collect())) for x in (scanned, scanned.where("doc_id >= 0"), scanned.repartition(5))]
    assert got[0] == got[1] == got[2] and len(got[0]) == len(texts)
    assert ["codes" in spark.read.parquet(f"{f}/chunks").columns for f in folders] == [False, False, True]


def test_texts_are_cut_in_columns(monkeypatch):
    """Words and their numbers as a plain cut by the same rule gives them, over block ends too; no Python object stands for each word."""
    import sys

    p = pieces.Pieces.load()
    stays = p.joined

    def plain(texts):
        number, found, counts = {}, [], []
        for t in texts:
            t = pieces.MARK + t.replace(" ", pieces.MARK) if t else ""
            cuts = [i for i in range(len(t)) if not i or t[i - 1 : i + 1] not in stays]
            words = [t[i:j] for i, j in zip(cuts, cuts[1:] + [len(t)] * bool(t), strict=True)]
            found += [number.setdefault(w, len(number)) for w in words]
            counts.append(len(words))
        return list(number), found, counts

    texts = [None, "", " ", "a b", "b ", " a▁ ▁b", "\n\n x", "中文中 \U0001f600\u0000é", "", "façade façade!", "▁"]
    for size in (1, 2, 3, 7, pieces.SPLIT_CHARS):
        monkeypatch.setattr(pieces, "SPLIT_CHARS", size)
        for some in (texts, texts[::-1], [], [None], ["", None], ["x"]):
            words, found, counts = pieces._cutter(p.pattern, p.joined)(some)
            assert ([w.replace(" ", pieces.MARK) for w in words.to_pylist()], found.tolist(), counts.tolist()) == plain(some)
    find = re.compile(p.pattern).findall
    words, found, counts = pieces._cutter(p.pattern, None)(texts)
    each = [find(pieces.MARK + t.replace(" ", pieces.MARK)) if t else [] for t in texts]
    assert words.take(pa.array(found)).to_pylist() == sum(each, []) and counts.tolist() == list(map(len, each))

    rng = np.random.default_rng(1)
    stock = ["".join(rng.choice(list("etaoinshrü"), int(rng.integers(2, 10)))) for _ in range(2_000)]
    many = [" ".join(rng.choice(stock, 300)) for _ in range(1_000)]
    cut = pieces._cutter(p.pattern, p.joined)
    blocks = sys.getallocatedblocks()
    got = cut(many)
    assert len(got[1]) >= 300_000 and sys.getallocatedblocks() - blocks < 10_000
