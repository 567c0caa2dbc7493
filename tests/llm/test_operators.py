"""Each operator against a brute-force version on small tables: nulls, empty and long texts, ties, repeated rows,
empty tables and clashing columns."""

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from treesample.llm import chunk_dedup, components, decontamination, katz, language, licenses, mixing, near_dedup, quality, training_order, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LOWER = str.maketrans({chr(i): chr(i + 32) for i in range(65, 91)})
SOLID, ALNUM = r"[^\x20\x09-\x0D]+", r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text, n=None, pattern=SOLID):
    return re.findall(pattern, (text or "").translate(LOWER))


def prose(rng, n, vocab=400):
    return " ".join(f"w{int(vocab * rng.random() ** 2)}é" if rng.random() < 0.1 else f"w{int(vocab * rng.random() ** 2)}" for _ in range(n))


def make(spark, rows):
    return spark.createDataFrame([r if len(r) == 5 else (*r, "en", "s", 0) for r in rows], SCHEMA)


@pytest.fixture(scope="module")
def corpus():
    rng = random.Random(3)
    base = [prose(rng, rng.randint(60, 200)) for _ in range(30)]
    texts = [*base, *base[:4], None, "", " \n\t", "one", "A b\nC", "x " * 3000]
    for b in base[:6]:
        w = b.split()
        for k in (1, 4, 9):
            v = list(w)
            for _ in range(k):
                v[rng.randrange(len(v))] = "changed%d" % rng.randrange(99)
            texts.append(" ".join(v))
    return [(i, t, ["en", "fr", None][i % 3], ["a", "b", None, "c"][i % 4], 0) for i, t in enumerate(texts)] + [(3, base[3], "en", "a", 0)]


# 1


def test_decontamination_equals_brute_force(spark, corpus):
    rng = random.Random(5)
    docs = [list(r) for r in corpus]
    items = [(i, " ".join(words(docs[i][1])[5 : 5 + n])) for i, n in ((0, 13), (1, 12), (2, 20), (3, 40), (4, 1), (5, 7))]
    items += [(6, None), (7, ""), (8, prose(rng, 30)), (8, prose(rng, 30)), (None, " ".join(words(docs[9][1])[:15]))]
    docs.append((500, "pre. " + items[8][1].upper().replace(" ", " -- ") + " post", "en", "a", 0))
    got = decontamination.report(make(spark, docs), spark.createDataFrame(items, "item_id long, text string")).collect()
    want = []
    for d in docs:
        w, hit, ids = words(d[1], pattern=ALNUM), set(), set()
        for i, t in items:
            x = words(t, pattern=ALNUM)
            n = min(13, len(x))
            grams = {tuple(x[k : k + n]) for k in range(len(x) - n + 1)} if n else set()
            for k in range(len(w) - n + 1):
                if n and tuple(w[k : k + n]) in grams:
                    hit |= set(range(k, k + n))
                    ids |= {str(i)} if i is not None else set()
        want.append((d[0], len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    assert sorted(map(tuple, got)) == sorted(want)


def test_decontamination_in_blocks_and_pass_through(spark, corpus):
    docs = make(spark, corpus).withColumn("contamination", F.lit(1))
    bench = spark.createDataFrame([(i, " ".join(words(corpus[i][1])[3:30])) for i in range(8)], "item_id long, text string")
    a = decontamination.find_contamination(docs, bench)
    b = decontamination.find_contamination(docs, bench, block_bytes=300)
    assert a.columns == [*docs.columns, "contamination_1"] == b.columns
    assert sorted(map(str, a.collect())) == sorted(map(str, b.collect()))
    assert decontamination.drop_contaminated(docs, bench).columns == docs.columns
    assert decontamination.report(docs, bench.limit(0)).where("n_hit > 0").count() == 0
    assert decontamination.report(docs.limit(0), bench).count() == 0


# 2


def test_licenses(spark):
    texts = ["x GNU General Public-License y gnu general public license", "Licensed under the Apache License, Version 2.0.", "Licensed under CC BY-NC 4.0.", "Released under the MIT License.", "mit licenses cc-bye", None, ""]
    got = {r["doc_id"]: r for r in licenses.report(make(spark, list(enumerate(texts)))).collect()}
    assert [(got[i]["n_base"], got[i]["first_word"], got[i]["last_word"], got[i]["base_labels"]) for i in range(7)] == [(2, 1, 6, "gpl"), (1, 3, 3, "apache"), (1, 2, 2, "cc-by"), (1, 3, 3, "mit"), (0, None, None, ""), (0, None, None, ""), (0, None, None, "")]
    assert "apache-2.0" in got[1]["labels"] and "cc-by-nc" in got[2]["labels"] and got[4]["labels"] == "" and got[1]["score"] == 1.0
    assert licenses.report(make(spark, []).limit(0)).count() == 0


def test_licenses_finds_all_notices_of_a_document(spark):
    """A document may hold many notices: none of their words is left out of the look-up."""
    labels = {"bsd", "isc", "mpl-2.0", "mit-text", "unlicense", "mit-notice", "apache-2.0", "gpl-3.0", "cc-by-4.0"}
    some = ". ".join(notice for label, notice, _ in licenses.NOTICES if label in labels)
    every = ".\n".join(notice for _, notice, _ in licenses.NOTICES)
    got = {r["doc_id"]: set(r["labels"].split(",")) for r in licenses.report(make(spark, [(0, some), (1, every), (2, "the of to"), (3, "a software")])).collect()}
    assert labels <= got[0]
    assert {label for label, _, _ in licenses.NOTICES} <= got[1]


def test_license_places_equal_brute_force(spark):
    rng = random.Random(4)
    parts = ["GNU", "General", "Public", "License", "Apache", "CC", "BY", "MIT", "x", "4.0", "é", "-"]
    texts = [" ".join(rng.choice(parts) for _ in range(rng.randint(0, 80))) for _ in range(150)]
    texts += [texts[0], "cc by " * 200_000, "gnu general public license " * 3]  # a repeated row and a text longer than a block
    got = {r["doc_id"]: r for r in licenses.report(make(spark, list(enumerate(texts)))).collect()}
    for i, t in enumerate(texts):
        w = words(t, pattern=ALNUM)
        at = [(k, label) for p, label in licenses.BASE.items() for k in range(len(w)) if w[k : k + len(p.split())] == p.split()]
        r, want = got[i], (len(w), len(at), min(at)[0] if at else None, max(at)[0] if at else None, ",".join(sorted({x for _, x in at})))
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == want, i
        assert set(r["base_labels"].split(",")) <= set(r["labels"].split(",")) and 0 <= r["score"] <= 1


def test_license_bodies_are_found_with_insertions(spark):
    body = {label: text for label, text, _ in licenses.NOTICES if label.endswith("-body")}
    texts = [f"Copyright 2020 someone. {t.upper()} The end." for t in body.values()]
    got = {r["doc_id"]: r for r in licenses.report(make(spark, [*enumerate(texts), (90, "Permission is hereby granted to nobody, free as in beer")])).collect()}
    for i, label in enumerate(body):
        assert label in got[i]["labels"].split(",") and got[i]["score"] == 1.0
    assert got[90]["labels"] == ""


# 3


class Katz:
    """The model by its definition, with dictionaries."""

    def __init__(self, rows, held):
        self.uni, self.two, self.three = collections.Counter(), collections.Counter(), collections.Counter()
        self.docs = 0
        for i, t, *_ in rows:
            if not held(i):
                s = ["<s>", *words(t), "</s>"]
                self.docs += 1
                self.uni.update(s[1:])
                self.two.update(zip(s, s[1:]))
                self.three.update(zip(s, s[1:], s[2:]))
        self.n, self.v = sum(self.uni.values()), len(self.uni)
        self.after: dict = collections.defaultdict(dict)
        for k, c in [*self.two.items(), *self.three.items()]:
            self.after[k[:-1]][k[-1]] = c
        self.d = {k: katz.discounts([sum(c == r for c in x.values()) for r in range(1, 7)]) for k, x in ((1, self.two), (2, self.three))}

    def p(self, w, h):
        if not h:
            return (self.uni[w] or 1) / (self.n + 1)
        seen = self.after.get(h)
        if not seen:
            return self.p(w, h[1:])
        kept = lambda c: c * (self.d[len(h)][c] if c <= 5 else (c + 1) / (c + 2))
        if w in seen:
            return kept(seen[w]) / sum(seen.values())
        free = 1 - sum(map(kept, seen.values())) / sum(seen.values())
        return free / (1 - sum(self.p(x, h[1:]) for x in seen)) * self.p(w, h[1:])

    def score(self, text):
        s = ["<s>", *words(text), "</s>"]
        return sum(math.log10(self.p(s[i], tuple(s[max(0, i - 2) : i]))) for i in range(1, len(s)))


def crc_held(i):
    return zlib.crc32(str(i).encode()) % 7 == 2


@pytest.fixture(scope="module")
def sentences():
    """Texts with frequent words and repeated passages, so that counts of all sizes occur; some words only where held out."""
    rng = random.Random(12)
    line = ["the " + prose(rng, 12, 30) for _ in range(12)]
    texts = [" ".join(rng.choice(line) if rng.random() < 0.6 else prose(rng, 9, 60) for _ in range(rng.randint(1, 12))) for _ in range(120)]
    texts += [None, "", "   ", "the", "never seen before", "THE w1 W2", texts[3], texts[3], "a " * 900]
    rows = [(i, t) for i, t in enumerate(texts)] + [(i, f"{texts[i - 300]} only{i} here {texts[7]}") for i in range(300, 340) if crc_held(i)]
    return [*rows, (None, "the w1 w2 w3"), (4, "again w1")]


def test_katz_equals_brute_force(spark, sentences):
    model = Katz(sentences, crc_held)
    got = collections.defaultdict(list)
    for r in katz.report(make(spark, sentences).repartition(3)).collect():
        got[r["doc_id"]].append(r)
    assert sum(map(len, got.values())) == len(sentences)
    for i, t in sentences:
        s = [*words(t), "</s>"]
        base = sum(math.log10((model.uni[x] + 1) / (model.n + model.v + 1)) for x in s)
        want = (crc_held(i), len(s), sum(model.uni[x] > 0 for x in s), model.n)
        assert any(tuple(r)[1:5] == want and r["base_score"] == pytest.approx(base) and r["score"] == pytest.approx(model.score(t)) for r in got[i]), (i, got[i], want, base, model.score(t))


def test_katz_is_the_same_however_it_is_dealt(spark, sentences):
    """Neither the words that executors hold nor the partitions (with them, which words are very frequent) nor the size
    of blocks changes a score."""
    docs = make(spark, sentences).repartition(3)
    held = F.coalesce(F.col("doc_id"), F.lit(0)) % 4 == 2
    model = Katz(sentences, lambda i: (i or 0) % 4 == 2)
    want = sorted((i is None, i or 0, round(model.score(t), 6)) for i, t in sentences)
    for vocabulary, part_tokens in ((1 << 17, 1 << 20), (1 << 17, 300), (5, 300), (0, 300), (0, 1 << 20)):
        got = katz.score(docs, held, vocabulary=vocabulary, part_tokens=part_tokens).collect()
        got = sorted((r["doc_id"] is None, r["doc_id"] or 0, round(r["score"], 6)) for r in got)
        assert [r[:2] for r in got] == [r[:2] for r in want]
        assert [r[2] for r in got] == pytest.approx([r[2] for r in want], abs=2e-6), (vocabulary, part_tokens)


def test_katz_cuts_long_texts_into_blocks(spark, sentences, monkeypatch):
    monkeypatch.setattr(katz, "SORTED", 50)
    monkeypatch.setattr(katz, "SORTED_BYTES", 700)
    model = Katz(sentences, crc_held)
    got = katz.report(make(spark, sentences)).collect()
    assert sorted(round(r["score"], 6) for r in got) == pytest.approx(sorted(round(model.score(t), 6) for _, t in sentences))


def test_katz_is_normalised(sentences):
    """Over all words that training knows and one that it doesn't, the probabilities behind every history sum to 1."""
    model = Katz(sentences, crc_held)
    assert any(min(x.values()) > 5 for x in model.after.values())  # also where no count is small
    for h in [*model.after, ("none",), ("w1", "none"), ()]:
        assert sum(model.p(w, h) for w in [*model.uni, "unseen"]) == pytest.approx(1), h


def test_katz_without_training_or_documents(spark):
    assert katz.report(make(spark, []).limit(0)).count() == 0
    (r,) = katz.score(make(spark, [(1, "a b")]), F.lit(True)).collect()
    assert tuple(r) == (1, True, 3, 0, 0, 0.0, 0.0)


# 4


def test_language_held_out_accuracy(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = language.report(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] > 0.9
    odd = language.report(make(spark, [(0, None), (1, "12 -- 3"), (2, "abc"), (3, "été", "fr", "s", 0)])).orderBy("doc_id").collect()
    assert [r["lang_pred"] for r in odd[:2]] == ["und", "und"] and odd[2]["lang_pred"] != "und"
    assert language.report(make(spark, []).limit(0)).count() == 0


# 5


def _components(rows, shingle):
    sets = []
    for i, t, *_ in rows:
        w = words(t)
        sets.append((i, {tuple(w[k : k + shingle]) for k in range(max(1, len(w) - shingle + 1))} if w else set()))
    low = {i: i for i, _ in sets}
    find = lambda x: x if low[x] == x else find(low[x])
    for a, (i, s) in enumerate(sets):
        for j, t in sets[:a]:
            if s and t and 100 * len(s & t) >= 80 * len(s | t):
                x, y = sorted((find(i), find(j)))
                low[y] = x
    return sorted((i, len(s), find(i)) for i, s in sets)


def test_near_duplicates_equal_brute_force(spark, corpus):
    got = near_dedup.report(make(spark, corpus)).collect()
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got) == _components(corpus, 4)
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)
    kept = near_dedup.drop_near_duplicates(make(spark, corpus), shingle=4)
    assert kept.columns == SCHEMA.replace(" long", "").replace(" string", "").split(", ")
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted({c for _, _, c in _components(corpus, 4)})
    odd = near_dedup.report(make(spark, [(None, "a b c d"), (None, None)])).collect()
    assert [r["component_id"] for r in odd] == [None, None] and all(r["kept"] for r in odd)
    assert near_dedup.report(make(spark, []).limit(0)).count() == 0


def test_near_duplicates_of_rows_that_share_an_id(spark):
    """Both texts of an id keep their links."""
    rng = random.Random(21)
    a, b = prose(rng, 80, 5000).split(), prose(rng, 80, 5000).split()
    rows = [(10, " ".join(a)), (10, " ".join(b)), (1, " ".join([*a[:-1], "other"])), (2, " ".join([*b[:-1], "other"])), (3, prose(rng, 80, 5000))]
    got = sorted((r["doc_id"], r["component_id"]) for r in near_dedup.report(make(spark, rows)).collect())
    assert got == [(1, 1), (2, 1), (3, 3), (10, 1), (10, 1)]
    assert sorted(r["doc_id"] for r in near_dedup.drop_near_duplicates(make(spark, rows), shingle=4).collect()) == [1, 3]


def test_large_group_is_split_into_blocks(spark):
    """A chain of variants: each is near its neighbours only, and there are more of them than a block holds."""
    w = [f"t{i}" for i in range(60)]
    rows = []
    for k in range(300):
        w[k % 60] = f"n{k}"
        rows.append((k, " ".join(w)))
    got = near_dedup.report(make(spark, rows)).select("component_id").distinct().collect()
    assert {r[0] for r in got} == {c for _, _, c in _components(rows, 4)}


def test_components_by_contraction(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(400), rng.randrange(400)) for _ in range(260)] + [(1000 + i, 1001 + i) for i in range(50)]
    got = {r["node"]: r["component"] for r in components.connected_components(spark.createDataFrame(edges, "a long, b long"), small=3).collect()}
    sets = components.UnionFind(1100)
    for a, b in edges:
        sets.join(a, b)
    assert got == {x: sets.find(x) for e in edges for x in e if e[0] != e[1]}


# 6


def test_warc_round_trip(spark):
    inner = "WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:99>\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    big = "x" * 1500
    rows = [(1, "u\nv", "a"), (2, None, None), (3, "u", big), (4, "u", big), (5, "u", big), (6, "u", "a" + inner * 3), (7, "u", "WARC/1.1\r\n"), (8, "u", inner), (9, "u", "é\r\n\r\n" * 300), (10, "u", inner + big), (11, "u", inner + big)]
    for setting in ("128m", "300"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", setting)
        got = {r["page_id"]: r for r in warc.report(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(2)).collect()}
        spark.conf.set("spark.sql.files.maxPartitionBytes", "128m")
        for i, _, html in rows:
            raw = (html or "").encode()
            assert (got[i]["payload_bytes"], got[i]["payload_digest"]) == (len(raw), hashlib.sha1(raw).hexdigest())
        assert {i: got[i]["refers_to"] for i in got if got[i]["record_type"] == "revisit"} == {3: 5, 4: 5, 10: 11}
    assert warc.report(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_warc_keeps_pages_with_long_urls(spark):
    """A header may be of any length: neither its page nor those behind it in the file are lost."""
    rows = [(1, "u", "a"), (2, "u" * 70_000, "b"), (3, "v" * 300_000, "x" * 1500), (4, "u", "x" * 1500), (5, "u", "c")]
    for setting in ("128m", "5000"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", setting)
        got = {r["page_id"]: r for r in warc.report(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)).collect()}
        spark.conf.set("spark.sql.files.maxPartitionBytes", "128m")
        assert {i: r["payload_digest"] for i, r in got.items()} == {i: hashlib.sha1(html.encode()).hexdigest() for i, _, html in rows}
        assert {i: r["refers_to"] for i, r in got.items() if r["record_type"] == "revisit"} == {3: 4}


# 7


def test_feistel_is_a_permutation():
    for n in (1, 2, 3, 17, 1000, 4097):
        p = training_order.feistel(np.arange(n), n, 5)
        assert sorted(p.tolist()) == list(range(n)) and (training_order.feistel(p, n, 5, inverse=True) == np.arange(n)).all()
    assert (training_order.feistel(np.arange(1000), 1000, 5) != training_order.feistel(np.arange(1000), 1000, 6)).any()


def test_shards_round_trip(spark, corpus, tmp_path):
    docs = make(spark, [r for r in corpus if r[0] != 3]).union(make(spark, [(900, "a  b\t\tc \n\n d  e 'll x's  "), (None, "z")]))
    n = training_order.materialise(docs, str(tmp_path / "s"), length=16, per_shard=10)
    rows = training_order.read_shards(spark, str(tmp_path / "s"), length=16).collect()
    assert sorted(r["slot"] for r in rows) == list(range(n))
    parts = collections.defaultdict(dict)
    for r in rows:
        parts[r["doc_id"]][r["seq_no"]] = bytes(r["ids"])
    enc = training_order.Tokenizer(training_order.read_ranks(training_order.TOKENIZER)).enc
    assert len(parts) == docs.count()
    for r in docs.collect():
        ids = b"".join(parts[r["doc_id"]][k] for k in sorted(parts[r["doc_id"]]))
        assert np.frombuffer(ids, "<u2").tolist() == [*enc.encode_ordinary(r["text"] or ""), training_order.END]
    size = training_order.record_bytes(16)
    for folder in (tmp_path / "s").glob("shard=*"):
        (file,) = folder.glob("part-*")
        assert file.stat().st_size % size == 0
    assert training_order.report(make(spark, []).limit(0)).count() == 0


# 8


def test_quality_measures_equal_brute_force(spark, corpus):
    rows = [*corpus, (700, "a b c a b c a b c"), (701, "# $x\n# $x\n\n \nq"), (702, "p q " * 40)]
    labels = spark.createDataFrame([(i, 1, 0) for i in range(20)] + [(1, 1, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    got = quality.report(make(spark, rows), labels).collect()
    want = collections.Counter()
    for i, t, *_ in rows:
        t = t or ""
        w = re.findall(SOLID, t)
        c, cover = collections.Counter(zip(w, w[1:], w[2:])), set()
        for k in range(len(w) - 2):
            if c[tuple(w[k : k + 3])] > 1:
                cover |= {k, k + 1, k + 2}
        lines = [x for x in t.split("\n") if re.search(SOLID, x)]
        want[i, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(cover), len(w) < 50 or 100 * len(cover) > 50 * len(w)] += 1
    assert collections.Counter(tuple(r)[:7] for r in got) == want
    assert all(not (r["kept"] and r["base_failed"]) for r in got)
    none = quality.report(make(spark, rows), labels.limit(0)).collect()
    assert all(r["score"] == 0 and r["kept"] != r["base_failed"] for r in none)
    assert quality.report(make(spark, []).limit(0), labels).count() == 0


# 9


def test_repeated_passages(spark):
    rng = random.Random(8)
    passage = prose(rng, 60, 9000)
    rows = [(i, prose(rng, 150, 9000)) for i in range(20)]
    for i in (3, 7, 11):
        rows[i] = (i, rows[i][1][: 200 + 13 * i] + " " + passage + " " + rows[i][1][200:])
    rows += [(30, None), (31, ""), (None, passage), (32, "zz " * 400), (33, "yy zz " + "zz " * 500)]
    spans = chunk_dedup.repeated_spans(make(spark, rows)).collect()
    assert {r["doc_id"] for r in spans} == {3, 7, 11, 32, 33}
    assert {r["doc_id"]: r["first_doc"] for r in spans if r["doc_id"] < 30} == {3: 3, 7: 3, 11: 3}
    text = dict(rows)
    for r in spans:
        if r["doc_id"] < 30:
            assert f" {passage} " in " " + text[r["doc_id"]].encode()[r["start"] : r["stop"]].decode() + " " and r["n_words"] <= 64
    cut = {r["doc_id"]: r["text"] for r in chunk_dedup.drop_repeats(make(spark, rows)).collect()}
    assert cut[3] == text[3] and len(cut[7]) < len(text[7]) - 150 and cut[0] == text[0]
    assert chunk_dedup.repeated_spans(make(spark, []).limit(0)).count() == 0


def shared_reach(a, b, i, j):
    """The longest equal bytes around a[i] and b[j], as (start, stop) in a, cut to whole characters."""
    lo, hi = 0, 0
    while i - lo > 0 and j - lo > 0 and a[i - lo - 1] == b[j - lo - 1]:
        lo += 1
    while i + hi < len(a) and j + hi < len(b) and a[i + hi] == b[j + hi]:
        hi += 1
    start, stop = i - lo, i + hi
    while start < len(a) and a[start] & 0xC0 == 0x80:
        start += 1
    while stop < len(a) and a[stop] & 0xC0 == 0x80:
        stop -= 1
    return start, stop


def test_repeated_spans_equal_brute_force(spark):
    """Passages of 51 words in two documents each: the spans are the longest equal bytes, character for character."""
    rng = random.Random(31)
    rows, planted = [], []
    for i in range(400):
        passage = prose(rng, 51, 10**6)
        front, back = [prose(rng, rng.randint(1, 40), 10**6) for _ in range(2)], [prose(rng, rng.randint(1, 40), 10**6) for _ in range(2)]
        glue = [rng.choice([" ", "\n", " é"]) for _ in range(2)]
        rows += [(2 * i + t, front[t] + glue[t] + passage + " " + back[t]) for t in range(2)]
        planted.append([len((front[t] + glue[t]).encode()) for t in range(2)])
    raw = {i: t.encode() for i, t in rows}
    want = set()
    for i, at in enumerate(planted):
        for t in range(2):
            start, stop = shared_reach(raw[2 * i + t], raw[2 * i + 1 - t], at[t], at[1 - t])
            begun = len([m for m in re.finditer(rb"(?<![^\x20\x09-\x0d])[^\x20\x09-\x0d]", raw[2 * i + t]) if start <= m.start() < stop])
            want.add((2 * i + t, start, stop, begun, 2 * i, t == 0))
    got = {tuple(r) for r in chunk_dedup.repeated_spans(make(spark, rows)).collect()}
    assert got <= want and len(got) >= 0.99 * len(want)  # whole passages without a common chunk are rare


def test_repeated_spans_leave_shorter_ones(spark):
    """Passages of 40 words are no spans; nor are phrases that different documents hold one by one."""
    rng = random.Random(33)
    phrases = [prose(rng, 12, 10**6) for _ in range(40)]
    rows = [(i, " ".join([p, prose(rng, 5, 10**6)])) for i, p in enumerate(phrases)]
    rows += [(100 + i, " ".join(rng.sample(phrases, 8))) for i in range(10)]
    short = prose(rng, 40, 10**6)
    rows += [(200 + i, " ".join([prose(rng, 30, 10**6), short, prose(rng, 30, 10**6)])) for i in range(5)]
    assert chunk_dedup.repeated_spans(make(spark, rows)).count() == 0


def test_repeated_spans_of_many_holders(spark):
    """Holders of parts, neighbouring passages with other holders, copies, repeated rows and long texts; what is cut
    out of one document stands in another that keeps it."""
    rng = random.Random(35)
    p, q = prose(rng, 80, 10**6), prose(rng, 90, 10**6)
    pw = p.split()
    rows = [(1, prose(rng, 20, 10**6) + " " + " ".join(pw[30:44])), (2, p), (3, f"{p} {q}"), (4, f"{q} {p}"), (5, q), (6, prose(rng, 9, 10**6) + " " + p), (6, prose(rng, 9, 10**6) + " " + p), (7, None), (8, ""), (9, prose(rng, 60000, 10**6) + " " + q)]
    rows += [(20 + i, rows[3][1]) for i in range(30)]
    docs = make(spark, rows)
    spans = chunk_dedup.repeated_spans(docs).collect()
    assert {r["doc_id"] for r in spans} == {2, 3, 4, 5, 6, 9, *range(20, 50)}
    assert {(r["doc_id"], r["first_doc"]) for r in spans if r["is_first"]} >= {(2, 2), (3, 3)}
    cut = collections.Counter()
    for r in chunk_dedup.drop_repeats(docs).collect():
        cut[p in (r["text"] or ""), "p"] += 1
        cut[q in (r["text"] or ""), "q"] += 1
        assert "\ufffd" not in (r["text"] or "")
    assert cut[True, "p"] == 1 and cut[True, "q"] == 1
    periodic = [(1, "same line here " * 60), (2, prose(rng, 30, 10**6))]
    assert [r["doc_id"] for r in chunk_dedup.repeated_spans(make(spark, periodic), inside=True).collect()] == [1]
    assert chunk_dedup.repeated_spans(make(spark, periodic)).count() == 0
    both = [*periodic, (3, "a longer line stands here again and again\n" * 50), (4, "Start. " + "a longer line stands here again and again\n" * 70)]
    assert {r["doc_id"]: r["n_words"] for r in chunk_dedup.repeated_spans(make(spark, both)).collect()} == {3: 400, 4: 560}


def test_chunks_resist_insertions():
    rng = random.Random(9)
    text = prose(rng, 4000, 9000).encode()
    cut = lambda b: [bytes(x) for x in np.split(np.frombuffer(b, np.uint8), chunk_dedup.chunk_ends(np.frombuffer(b, np.uint8), np.array([0, len(b)])))]
    before, after = cut(text), cut(text[:9000] + b"inserted" + text[9000:])
    assert b"".join(before) == text and len(set(before) - set(after)) <= 4


def test_any_column_names(spark, corpus):
    """Columns of the names that operators use inside pass through."""
    docs = make(spark, corpus)
    for c in ("_cuts", "_cut_doc", "_mix_copies", "_mix_doc_id", "_mix_copy", "_ratios", "quality", "contamination", "size", "ratio", "prob", "bucket", "weight", "row", "_row", "n", "c", "key"):
        docs = docs.withColumn(c, F.lit(c))
    bench = spark.createDataFrame([(1, "q r s")], "item_id long, text string")
    labels = spark.createDataFrame([(r[0], 1, 0) for r in corpus], "doc_id long, quality int, toxic int")
    for out in (chunk_dedup.drop_repeats(docs), mixing.mix(docs), near_dedup.drop_near_duplicates(docs), decontamination.drop_contaminated(docs, bench), quality.keep_good(docs, quality.trusted(labels))):
        assert out.columns == docs.columns and out.count() > 0
    assert katz.report(docs).count() == licenses.report(docs).count() == training_order.report(docs).select("doc_id").distinct().count() + 1 == len(corpus)


# 10


def test_targets_fill_up_to_caps():
    assert mixing.targets([100, 100, 100]) == pytest.approx([187.5, 75.0, 37.5])
    got = mixing.targets([10, 1000, 1000])
    assert got[0] == 30 and sum(got) == pytest.approx(2010)
    assert mixing.targets([]) == [] and mixing.targets([0, 0]) == [0, 0]


def test_mixing_is_balanced_and_repeats(spark):
    rng = random.Random(2)
    rows = [(i, prose(rng, rng.randint(1, 60)), "en", rng.choice(["a", "b", "c", None]), 0) for i in range(900)]
    rows += [(5000, None, "en", "a", 0), (7, rows[7][1], "en", rows[7][3], 0), (None, "q r", None, None, 0)]
    docs = make(spark, rows)
    a, b = (sorted(map(str, mixing.report(d).collect())) for d in (docs, docs.repartition(9)))
    assert a == b and len(a) == len(rows)
    by = mixing.plan_mix(docs, bucket=64).groupBy("source").agg(F.sum(F.col("size") * F.col("copies") * F.col("rows")).alias("taken"), F.max("target").alias("target"), F.max("copies").alias("most"))
    for r in by.collect():
        assert abs(r["taken"] - r["target"]) <= 130 and r["most"] <= 3, r
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns
    assert mixed.count() == mixing.plan_mix(docs).agg(F.sum(F.col("copies") * F.col("rows"))).first()[0]
    assert mixing.report(docs.limit(0)).count() == 0
