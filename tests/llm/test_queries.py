"""The registered queries over whole small tables, with hostile rows added, against plain rewritings of what they must return."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest

import corpus_pipeline
from pagesort.llm import mixing, near_duplicates, quality_rules
from pagesort.llm.queries import QUERIES

SMALL = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SHARED = " ".join(f"passage{i}" for i in range(60))
HOSTILE = [
    None,
    "",
    " \n\t\x0b\x0c\r ",
    "   unusual\u0085blanks\u001c stay\u001fwords",
    "😀 mail a.b@x.org 😀 9.9.9.9 😀 +49 (030) 1234-5678 ☃",
    "a@b@c.com a@b.com_x@y.org x@-.a@b.c %@.com @ a@b a@b. a@b.c.d.e-",
    "1.2.3.4.5.6.7.8 256.1.1.1 001.002.003.004 1.2.3 0000000000000255.1.1.1 99999999999999999999.1.1.1 1.2.3.4",
    "4111 1111 1111 1111 4111-1111-1111-1111 4111  1111 1111 1111 41111111111111112 0000000000000 378282246310005 4111 1111 1111 1111 1",
    "+1 +12 +1234567890 +1 (2) 3.4-5 6 7 8 9 +123456789012345 +1234567890123456 ++49 30 123456 7-",
    "CC BY cc-by CC_BY ccé by all rights\nreserved ALL RIGHTS RESERVED general public license cc by cc by",
    "K İ École ALL rights reserved",
    "same line\nsame line\n same line\n\n \n\nother\nsame line",
    "x " * 300,
    "a b c " * 40 + "tail",
    "w" * 30000,
    " ".join(f"u{i}" for i in range(12000)),
    f"before {SHARED} after",
    f"{SHARED}",
    f"other {SHARED} end {SHARED}",
    "# $ % & | < > * " * 20,
]


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    """(folder, documents): the smallest tables with the hostile documents."""
    where = tmp_path_factory.mktemp("tables")
    docs = pd.read_parquet(f"{SMALL}/documents.parquet")
    top = int(docs.doc_id.max()) + 1
    more = pd.DataFrame({"doc_id": range(top, top + len(HOSTILE)), "text": HOSTILE, "lang": None, "source": [None if i % 3 == 0 else f"src{i % 2}" for i in range(len(HOSTILE))]})
    docs = pd.concat([docs, more.assign(n_chars=[len(t or "") for t in HOSTILE])], ignore_index=True)
    docs["text"] = docs["text"].astype(object).where(docs["text"].notna(), None)
    docs.to_parquet(where / "documents.parquet")
    for name in ("labels", "embeddings", "pages"):
        pd.read_parquet(f"{SMALL}/{name}.parquet").to_parquet(where / f"{name}.parquet")
    return str(where), docs


def rows(spark, tables, name):
    return {r.doc_id: r for r in QUERIES[name](spark, tables[0]).collect()}


def test_quality_statistics(spark, tables):
    got = rows(spark, tables, "op2_quality_rules")
    assert len(got) == len(tables[1])
    for i, text in zip(tables[1].doc_id, tables[1].text, strict=True):
        t = text or ""
        w = WORD.findall(t)
        seen, dup = set(), 0
        for line in t.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        n = Counter(zip(w, w[1:], w[2:]))
        inside = {p for k in range(len(w) - 2) if n[tuple(w[k : k + 3])] > 1 for p in range(k, k + 3)}
        failed = len(w) < 50 or 100 * len(inside) > 50 * len(w)
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(inside), failed), i
        assert not (r.base_failed and r.kept)


def test_mix(spark, tables):
    got = rows(spark, tables, "op3_mixing")
    docs = tables[1]
    size = {i: len(WORD.findall(t or "")) for i, t in zip(docs.doc_id, docs.text, strict=True)}
    per = defaultdict(int)
    for i, s in zip(docs.doc_id, docs.source, strict=True):
        per[s if isinstance(s, str) else None] += size[i]
    want = mixing.targets({s: float(n) for s, n in per.items()})
    assert sum(want.values()) == pytest.approx(min(1.5 * sum(per.values()), 2 * sum(per.values())))
    taken = defaultdict(int)
    for i, s in zip(docs.doc_id, docs.source, strict=True):
        s = s if isinstance(s, str) else None
        r = got[i]
        assert (r.size, r.source_size) == (size[i], per[s]) and r.target == pytest.approx(want[s])
        assert r.taken in (0, size[i], 2 * size[i])
        taken[s] += r.taken
    for s, t in want.items():
        mine = [size[i] for i, x in zip(docs.doc_id, docs.source, strict=True) if (x if isinstance(x, str) else None) == s]
        assert abs(taken[s] - t) <= max(0.05 * t, max(mine)), (s, taken[s], t)
    again = rows(spark, tables, "op3_mixing")
    assert {i: r.taken for i, r in got.items()} == {i: r.taken for i, r in again.items()}


def base_spans(t):
    def luhn(d):
        return sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(d))) % 10 == 0

    out = []
    for k, kind, pattern in ((0, "email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), (1, "ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), (2, "card", r"[0-9]([\x20-]?[0-9])+"), (3, "phone", r"\+[0-9][\x20().0-9-]+[0-9]")):
        for m in re.finditer(pattern, t):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "email" or (kind == "ip" and all(int(p) <= 255 for p in m[0].split("."))) or (kind == "card" and 12 <= len(d) <= 19 and luhn(d)) or (kind == "phone" and 9 <= len(d) <= 15):
                out.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}", kind))
    return sorted(out)


def test_personal_data(spark, tables):
    got = rows(spark, tables, "op5_personal_data")
    assert len(got) == len(tables[1])
    for i, text in zip(tables[1].doc_id, tables[1].text, strict=True):
        base, r = base_spans(text or ""), got[i]
        n = Counter(x[3] for x in base)
        assert (r.n_email, r.n_ip, r.n_card, r.n_phone) == (n["email"], n["ip"], n["card"], n["phone"]), (i, base, r.spans)
        assert r.base_sha256 == hashlib.sha256(",".join(x[2] for x in base).encode()).hexdigest(), i
        assert {x[2] for x in base} <= set(r.spans.split(","))


def test_license_base(spark, tables):
    got = rows(spark, tables, "op6_license_scan")
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    for i, text in zip(tables[1].doc_id, tables[1].text, strict=True):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(lower))
        at, labels = [], set()
        for phrase, label in (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved")):
            p = phrase.split()
            here = [k for k in range(len(w) - len(p) + 1) if w[k : k + len(p)] == p]
            at += here
            labels |= {label} if here else set()
        r = got[i]
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == (len(w), len(at), min(at, default=None), max(at, default=None), ",".join(sorted(labels))), i
        assert labels <= set(r.labels.split(",")) and r.labels == ",".join(sorted(set(r.labels.split(",")))) and 0 <= r.score <= 1


def test_windows(spark, tables):
    got = rows(spark, tables, "op7_substring_dedup")
    every = [WORD.findall(t or "") for t in tables[1].text]
    n = Counter(tuple(w[k : k + 35]) for w in every for k in range(len(w) - 34))
    for i, w in zip(tables[1].doc_id, every, strict=True):
        gone = {p for k in range(len(w) - 34) if n[tuple(w[k : k + 35])] > 1 for p in range(k, k + 35)}
        kept = " ".join(x for p, x in enumerate(w) if p not in gone)
        assert (got[i].n_words, got[i].n_removed, got[i].kept_sha256) == (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()), i


def test_near_duplicate_classes(spark, tables):
    got = rows(spark, tables, "op10_near_duplicates")
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for i, t in zip(tables[1].doc_id, tables[1].text, strict=True):
        w = WORD.findall((t or "").translate(lower))
        sets[i] = {tuple(w)} if len(w) == 1 else set(zip(w, w[1:]))
    comp = {i: i for i in sets}

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    ids = sorted(sets)
    for x, a in enumerate(ids):
        for b in ids[x + 1 :]:
            p, q = sets[a], sets[b]
            if p and q and 100 * min(len(p), len(q)) >= 80 * max(len(p), len(q)) and 100 * len(p & q) >= 80 * len(p | q):
                u, v = sorted((root(a), root(b)))
                comp[v] = u
    assert {i: (r.n_shingles, r.component_id, r.kept) for i, r in got.items()} == {i: (len(sets[i]), root(i), root(i) == i) for i in ids}


def test_languages_held_out(spark, tables):
    got = rows(spark, tables, "op8_language_mixture")
    docs = tables[1]
    right = total = 0
    for i, t, lang in zip(docs.doc_id, docs.text, docs.lang, strict=True):
        r = got[i]
        assert r.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= r.score <= 1
        assert (r.lang_pred == "und") >= (t is None or not any(c.isalpha() for c in t))
        if r.held_out and isinstance(lang, str) and len(WORD.findall(t)) >= 20:
            total, right = total + 1, right + (r.lang_pred == lang)
    assert total >= 20 and right / total >= 0.95, (right, total)


def test_nearest_recall(spark, tables):
    emb = pd.read_parquet(f"{SMALL}/embeddings.parquet")
    v = {i: np.asarray(x, dtype=np.float64) for i, x in zip(emb.vec_id, emb.embedding, strict=True)}
    ids = np.array(sorted(v))
    m = np.stack([v[i] for i in ids])
    got = defaultdict(list)
    for r in QUERIES["op1_additive_quantisation"](spark, tables[0]).collect():
        assert r.score == pytest.approx(float(v[r.query_id] @ v[r.vec_id]), abs=1e-9) and r.query_id != r.vec_id
        got[r.query_id].append((r["rank"], r.vec_id, r.score))
    assert set(got) == {i for i in ids if i % 20 == 0}
    hit = 0
    for q, found in got.items():
        found.sort()
        assert [x[0] for x in found] == list(range(1, 21)) and found == sorted(found, key=lambda x: (-x[2], x[1]))
        s = m @ v[q]
        best = [i for i in ids[np.lexsort((ids, -s))] if i != q][:20]
        hit += len(set(best) & {x[1] for x in found})
    assert hit >= 0.9 * 20 * len(got)


def test_main_text_of_articles(spark, tables):
    """Against the pages' own article elements, plainly cut out of pages whose article holds nothing but text blocks."""
    pages = pd.read_parquet(f"{SMALL}/pages.parquet").set_index("page_id")
    share, n = 0.0, 0
    for r in QUERIES["op9_main_text"](spark, tables[0]).collect():
        assert r.n_chars == len(r.text) and r.url == pages.url[r.page_id] and not re.search(r"[ \t]{2}|^\s|\s$|\n\n", r.text)
        m = re.findall(r"<article[^>]*>(.*?)</article>", pages.html[r.page_id] or "", re.S)
        if len(m) == 1 and not re.search(r"<(?!/?(?:p|h\d|b|i|em|strong|a|br|li|ul)\b)", m[0]):
            a, b = Counter(WORD.findall(re.sub(r"<[^>]*>", " ", m[0]))), Counter(WORD.findall(r.text))
            share += 2 * (a & b).total() / max(1, a.total() + b.total())
            n += 1
    assert n == 0 or share / n >= 0.95, (share, n)


def test_pieces_agree_with_the_library(spark, tables):
    import sentencepiece

    from pagesort.llm import pieces

    m = sentencepiece.SentencePieceProcessor(model_file=pieces.MODEL)
    got = rows(spark, tables, "op4_sentencepiece")
    for i, t in zip(tables[1].doc_id, tables[1].text, strict=True):
        if t and len(t) < 20000:
            ids = np.array(m.encode(t), dtype="<i4")
            assert (got[i].n_tokens, got[i].ids_sha256) == (len(ids), hashlib.sha256(ids.tobytes()).hexdigest()), i
        assert got[i].round_trip


def test_pipeline(spark, tables):
    """Stages on their own inputs: rules, classes and redaction by plain rewritings; the mix by its bounds; ids by decoding."""
    where, docs = tables
    text = dict(zip(docs.doc_id, docs.text, strict=True))
    d = spark.read.parquet(f"{where}/documents.parquet")
    stage = dict(corpus_pipeline.STAGES)
    kept = stage["quality_rules"](spark, d, where)
    assert kept.columns == d.columns
    verdict = {r.doc_id for r in quality_rules.judge(d, quality_rules.learn(d, spark.read.parquet(f"{where}/labels.parquet")), keep=["doc_id"]).where("__kept").collect()}
    assert {r.doc_id for r in kept.collect()} == verdict and all(len(WORD.findall(text[i])) >= 50 for i in verdict)
    one = stage["near_duplicates"](spark, kept, where)
    classes = {r.doc_id: r.least for r in near_duplicates.classes(kept).collect()}
    assert sorted(r.doc_id for r in one.collect()) == sorted(set(classes.values()))
    clean = stage["personal_data"](spark, one, where)
    assert clean.columns == d.columns
    for r in clean.collect():
        assert not [x for x in base_spans(r.text) if x[3] in ("email", "card")] and r.n_chars == len(r.text)
        if not base_spans(text[r.doc_id]) and not re.search(r"[0-9@\[(]", text[r.doc_id]):
            assert r.text == text[r.doc_id]
    out = corpus_pipeline.run(spark, where).collect()
    times = Counter(r.doc_id for r in out)
    assert out and set(times) <= set(classes.values()) and max(times.values()) <= 2
    assert all(r.round_trip and len(r.ids) == r.n_tokens for r in out)
    assert math.isfinite(sum(r.n_tokens for r in out))
