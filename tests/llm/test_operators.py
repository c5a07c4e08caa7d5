"""The text operators against brute force on small fixtures, and their edge cases."""

import hashlib
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from latticegraph import session
from latticegraph.llm import common, decontam, html_blocks, langid, license_scan, minhash, pii, piece_sampler, quality_knn, token_files, topk

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau".split()
DOCS = "doc_id long, text string"


def text_of(n, seed=0, k=len(WORDS)):
    rng = np.random.default_rng(seed)
    return " ".join(WORDS[i] for i in rng.integers(0, k, n))


# decontamination


def brute_hits(text, items):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    hit, owners = set(), set()
    for item, body in items:
        own = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), body or ""))
        for k in range(max(1, len(own) - 9)) if own else ():
            w = own[k : k + 10]
            for at in range(len(words) - len(w) + 1):
                if words[at : at + len(w)] == w:
                    hit.update(range(at, at + len(w)))
                    owners.add(str(item))
    return len(words), len(hit), sorted(owners)


def test_decontamination_matches_brute_force(spark):
    long_item = text_of(14, 5)
    items = [(1, long_item), (2, "alpha beta"), (3, None), (4, ""), (5, "Σigma É1"), (1, long_item), (6, text_of(10, 9))]
    texts = [None, "", "...", long_item.upper() + "! " + long_item, text_of(300, 1, 4), "x " + long_item[:40], "σigma é1 Σigma É1", text_of(3000, 2), "alpha", text_of(10, 9) + " " + text_of(10, 9)]
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(texts)] + [(3, texts[3])], DOCS).withColumn("item_id", F.lit(9)).withColumn("n_words", F.lit("x"))
    bench = spark.createDataFrame(items, "item_id long, text string")
    rows = decontam.contamination(docs, bench).collect()
    assert len(rows) == len(texts) + 1
    for r in rows:
        n, hit, owners = brute_hits(texts[r.doc_id], items)
        assert (r.n_words, r.n_hit, r.n_items, r.contaminated) == (n, hit, len(owners), hit > 0), r
        assert r.items_sha256 == hashlib.sha256(",".join(owners).encode()).hexdigest()


def test_decontamination_by_blocks_and_removal(spark):
    item = text_of(12, 5)
    bench = spark.createDataFrame([(1, item), (2, "unicorn"), (3, text_of(10, 9))], "item_id long, text string")
    docs = spark.createDataFrame([(0, f"Start here. {item}, then go on."), (1, "clean"), (2, None), (3, "a unicorn b")], DOCS)
    one = decontam.scan(docs, bench).drop("text").collect()
    many = decontam.scan(docs, bench, block_bytes=20).drop("text").collect()
    assert sorted(map(str, one)) == sorted(map(str, many))
    book = text_of(400, 31, 19)
    bench_long = bench.union(spark.createDataFrame([(7, book)], bench.schema))
    more = docs.union(spark.createDataFrame([(9, "see " + " ".join(book.split()[37:59]) + " there"), (10, book)], DOCS))
    one, many = ({r.doc_id: str(r) for r in decontam.contamination(more, bench_long).collect()}, {r.doc_id: str(r) for r in decontam.scan(more, bench_long, block_bytes=500).drop("text").collect()})
    assert "22" in one[9] and str(many[10]).count("start=0, end=400") == 1
    split = {r.doc_id: (r["__words"], [tuple(s) for s in r["__spans"]], r["__items"]) for r in decontam.scan(more, bench_long, block_bytes=500).collect()}
    assert split == {r.doc_id: (r["__words"], [tuple(s) for s in r["__spans"]], r["__items"]) for r in decontam.scan(more, bench_long).collect()}
    cut = {r.doc_id: r.text for r in decontam.remove(docs, bench).collect()}
    assert cut == {0: "Start here. , then go on.", 1: "clean", 2: None, 3: "a  b"}
    one_worker = decontam.remove(docs, bench)._jdf.queryExecution().executedPlan().toString()
    assert one_worker.count("MapInArrow") == 1, "a task has one Python worker, not one to find and one to cut"
    assert decontam.contamination(docs.limit(0), bench).count() == 0
    assert decontam.contamination(docs, bench.limit(0)).where("contaminated").count() == 0


def test_fm_index_counts_and_locates():
    rng = np.random.default_rng(3)
    s = np.append(rng.integers(1, 4, 400), 0)
    s = np.append(np.concatenate([s[:-1], s[:60]]), 0)
    index = decontam.FMIndex(s, 3, step=7)
    for n in (1, 2, 5):
        for _ in range(20):
            at = int(rng.integers(0, 300))
            p = s[at : at + n]
            phrase = np.ones((1, 10), np.int64)
            phrase[0, 10 - n :] = p
            low, high = index.search(phrase, np.array([n]))
            want = [k for k in range(len(s) - n) if (s[k : k + n] == p).all()]
            assert sorted(index.locate(np.arange(low[0], high[0])).tolist()) == want


# near duplicates


def brute_components(rows):
    def grams(t):
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if x]
        return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()

    sets = {i: grams(t) for i, t in rows}
    comp = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                both = len(sets[a] & sets[b])
                if a != b and both and 100 * both >= 75 * len(sets[a] | sets[b]) and comp[b] < comp[a]:
                    comp[a], changed = comp[b], True
    return {i: (len(sets[i]), comp[i]) for i in sets}


def test_near_duplicates_match_brute_force(spark):
    rng = np.random.default_rng(1)
    rows = [(0, None), (1, ""), (2, "one two"), (3, "ONE  two"), (4, "one two three")]
    base = text_of(120, 7).split()
    for k in range(60):
        words = list(base)
        for _ in range(int(rng.integers(0, 9))):
            words[int(rng.integers(0, len(words)))] = f"w{int(rng.integers(0, 1000))}"
        rows.append((100 - k, " ".join(words)))
    rows += [(200 + k, text_of(80, 50 + k)) for k in range(10)]
    docs = spark.createDataFrame(rows, DOCS).withColumn("rep", F.lit(1)).withColumn("key", F.lit("a"))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in minhash.near_duplicates(docs).collect()}
    assert got == brute_components(rows)
    kept = minhash.one_of_each(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {c for _, c in got.values()}
    assert minhash.near_duplicates(docs.limit(0)).count() == 0


def test_residual_links_join_components(spark):
    """A chain whose ends are far from the smallest id still becomes one component."""
    words = [f"x{k}" for k in range(100)]
    chain = []
    for k in range(12):
        chain.append((k * 7 % 12, " ".join(words[k * 3 : k * 3 + 60])))
    rows = [r for r in chain if r[0] is not None]
    docs = spark.createDataFrame(rows, DOCS)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in minhash.near_duplicates(docs).collect()}
    assert got == brute_components(rows)


def test_few_links_take_few_tasks_and_many_links_give_the_same(spark, monkeypatch):
    """Pipeline on check_h: rounds over all partitions filled the disk with small files; few links need none."""
    links = [(k, k + 1) for k in range(20)] + [(k, 100) for k in range(60, 70)] + [(-5, -5), (100, 59), (300, 200), (200, -9)]
    want = {**dict.fromkeys(range(21), 0), **dict.fromkeys([*range(59, 70), 100], 59), -5: -5, **dict.fromkeys([-9, 200, 300], -9)}
    stored = minhash.stored(spark.createDataFrame(links, "c long, id long").repartition(4))
    sc = spark.sparkContext

    def tasks_of(name):
        sc.setJobGroup(name, name)
        try:
            found = [(r.id, r.comp) for r in minhash.joined_up(stored).collect()]
        finally:
            sc._jsc.clearJobGroup()
        assert len(found) == len(want) and dict(found) == want
        status = sc.statusTracker()
        stages = {s for j in status.getJobIdsForGroup(name) for s in status.getJobInfo(j).stageIds}
        return sum(i.numTasks for s in stages if (i := status.getStageInfo(s)))

    few = tasks_of("few")
    monkeypatch.setattr(minhash, "GATHERED", 3)
    assert few <= 12 < tasks_of("many")
    assert minhash.joined_up(stored.limit(0)).count() == 0


def test_stored_tables_give_native_memory_back(spark, monkeypatch):
    """Pipeline at 6 GB: what the driver's JVM holds beside its heap must not pile up from plan to plan."""
    said = []
    monkeypatch.setattr(common, "give_back", lambda s: said.append(session.give_back(s)))
    assert common.stored(spark.range(3)).count() == 3
    assert len(said) == 1 and (said[0] is None or "rim" in said[0])


# top-k


def test_top_k_matches_brute_force(spark):
    rng = np.random.default_rng(2)
    v = rng.normal(size=(300, 8)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    v[50:120] = v[40]
    rows = [(k, [float(x) for x in v[k]]) for k in range(300)] + [(1000, None), (1001, [None] * 8), (1002, [float("nan")] * 8), (1003, [float("inf")] * 8), (None, [0.1] * 8), (1020, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("id", F.lit("clash"))
    got: dict = {}
    for r in topk.top_k(df, F.col("vec_id") % 20 == 0, 20).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    q = np.floor(64 * v.astype(np.float64)).astype(np.int64)
    for i in range(0, 300, 20):
        s = q @ q[i]
        want = sorted(((-int(s[j]), j) for j in range(300) if j != i))[:20]
        assert sorted(got[i]) == [(k + 1, j, -x) for k, (x, j) in enumerate(want)]
    assert len(got) == 15
    assert topk.top_k(df.limit(0), F.col("vec_id") % 20 == 0, 20).count() == 0


# personal data

PLAIN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(d))) % 10 == 0


def brute_spans(text):
    out = []
    for n, (kind, p) in enumerate(PLAIN.items()):
        for m in re.finditer(p, text):
            digits = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(x) > 255 for x in m[0].split(".")) or kind == "card" and not (12 <= len(digits) <= 19 and luhn(digits)) or kind == "phone" and not 9 <= len(digits) <= 15:
                continue
            out.append((m.start(), n, f"{kind}:{m.start()}:{m.end()}"))
    return [x[2] for x in sorted(out)]


def test_top_k_of_repeated_ids(spark):
    # the rows of 1000 lie on its own pivot and are as many as the bound takes; the others lie far off
    rows = [(1000, [100.0, 0.0])] * 10 + [(k, [-90.0 - k / 4, 1.0]) for k in range(1, 13)]
    got = topk.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") == 1000, 5).orderBy("rank").collect()
    assert [(r.query_id, r.vec_id) for r in got] == [(1000, k) for k in range(1, 6)]


def brute_top_k(rows, asks, k):
    """Exact scores with Python's whole numbers; a query asks with the least bytes of its id."""
    code = {n: [int(np.floor(np.float64(np.float32(x)) * 64)) for x in v] for n, (_, v) in enumerate(rows)}
    out = []
    for q in sorted({i for i, _ in rows if asks(i)}):
        own = min((np.array(code[n], np.float64).tobytes(), n) for n, (i, _) in enumerate(rows) if i == q)[1]
        best = sorted((-sum(a * b for a, b in zip(code[own], code[n], strict=True)), i) for n, (i, _) in enumerate(rows) if i != q)[:k]
        out += [(q, r + 1, i, max(-(2**63), min(2**63 - 1, -s))) for r, (s, i) in enumerate(best)]
    return out


@pytest.mark.parametrize("scale", [1.0, 1e7, 1e9, 1e20])
def test_top_k_of_large_vectors_and_many_rows_an_id(spark, scale):
    rng = np.random.default_rng(8)
    near = [(k, [scale + float(x) * max(1.0, scale / 1e8) for x in rng.integers(-3, 4, 2)]) for k in range(60)]
    rows = near + [(20, [scale, 3.0])] * 30 + [(7, [scale, 5.0])] * 30 + [(k, [float(x) for x in rng.normal(size=2) * scale]) for k in range(60, 100)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = topk.top_k(df, F.col("vec_id") % 20 == 0, 20).collect()
    assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got) == brute_top_k(rows, lambda i: i % 20 == 0, 20)


def test_personal_data_matches_brute_force(spark):
    texts = [None, "", "a@b.c_d@e.f x@y", "é +1 (23) 456-7890 😀 4111 1111 1111 1111, 1.2.3.4.5.6.7.8", "001.2.3.0004 999.1.1.1 ..a@b-c.d.e@f.g", "9" * 3000, "4111-1111-1111-1111 " * 40, "x" * 5000 + "@", "+1" * 50, "a@b.c\n\nno\nd@e.f 10.0.0.1"]
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(texts)] + [(None, "q@r.s"), (2, texts[2])], DOCS).withColumn("email", F.lit(1))
    rows = pii.spans(docs).collect()
    assert len(rows) == 12
    for r in rows:
        text = "q@r.s" if r.doc_id is None else texts[r.doc_id] or ""
        base = [s for s in r.spans.split(",") if s and not s.startswith("term")]
        assert base == brute_spans(text), r
        assert r.base_sha256 == hashlib.sha256(",".join(base).encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(s.startswith(k) for s in base) for k in PLAIN]


def test_telling_words_and_sanitising(spark):
    rows = [(k, f"note {k} zorblax lives at secret{'abcdefgh'[k]} kim@x.org today\nclean line") for k in range(4)] + [(10 + k, "an ordinary note about nothing today") for k in range(40)]
    docs = spark.createDataFrame(rows, DOCS).withColumn("__key", F.lit(0))
    found = {r.doc_id: r.spans for r in pii.spans(docs).collect()}
    at = rows[0][1].index("zorblax")
    assert f"term:{at}:{at + 7}" in found[0] and found[10] == ""
    changed = pii.sanitise(docs)
    assert changed.columns == docs.columns
    text = {r.doc_id: r.text for r in changed.collect()}
    assert "<EMAIL>" in text[0] and "zorblax" not in text[0] and "clean line" in text[0] and text[10] == rows[4][1] and len(text) == 44


def test_telling_words_go_wherever_they_stand(spark):
    rows = [(k, f"note {k} from Zorblax at kim@x.org\nlater ZORBLAX left") for k in range(10)] + [(20, "we met zorblax, again"), (21, None)] + [(30 + k, "an ordinary note from later") for k in range(200)]
    docs = spark.createDataFrame(rows, DOCS)
    found = {r.doc_id: r.spans.split(",") for r in pii.spans(docs).collect()}
    for k, word in ((0, "ZORBLAX"), (20, "zorblax")):
        at = dict(rows)[k].index(word)
        assert f"term:{at}:{at + 7}" in found[k]
    text = {r.doc_id: r.text for r in pii.sanitise(docs).collect()}
    assert "zorblax" not in "".join(t.lower() for t in text.values() if t) and text[20] == "we met , again"
    assert text[21] is None and text[30] == rows[12][1] and len(text) == len(rows)


def test_words_beside_rare_and_copied_entities_are_weighed(spark):
    rows = [(0, "write to Quentrill at solo@x.org")] + [(1 + k, "ring Brimwald on +1 234 567 8901") for k in range(30)] + [(40 + k, "an ordinary note to write at home, or ring on Monday") for k in range(200)]
    text = {r.doc_id: r.text for r in pii.sanitise(spark.createDataFrame(rows, DOCS)).collect()}
    assert text[0] == "write to  at <EMAIL>" and text[1] == text[30] == "ring  on <PHONE>" and text[40] == rows[31][1]


def brute_telling(texts, least):
    """Largest share of the pointwise mutual information of word and entity in the entity's information, all counts in rows."""
    together, holders, users = {}, {}, {}
    for n, text in enumerate(texts):
        for w in {w.lower() for w in re.findall(r"[^\W\d_]+", text or "")}:
            users.setdefault(w, set()).add(n)
        for line in (text or "").split("\n"):
            for e in {x.lower() for x in re.findall(r"[a-z]+@x\.org", line)}:
                holders.setdefault(e, set()).add(n)
                for w in {w.lower() for w in re.findall(r"[^\W\d_]+", line)}:
                    together.setdefault((e, w), set()).add(n)
    out = {}
    for (e, w), both in together.items():
        total, n = len(texts), len(holders[e])
        share = np.log(total * len(both) / (n * len(users[w]))) / np.log((total + 1.0) / n)
        if share >= least:
            out[w] = max(out.get(w, 0.0), share)
    return out


def test_telling_words_match_brute_force_with_repeated_rows(spark):
    rng = np.random.default_rng(4)
    names, people = [f"name{c}" for c in "abcdefgh"], ["kim", "lee", "ann"]
    rows = []
    for k in range(60):
        lines = [text_of(6, 100 + k)]
        for _ in range(int(rng.integers(0, 3))):
            who = rng.choice(3, int(rng.integers(1, 3)), replace=False)
            lines.append(" ".join([text_of(2, int(rng.integers(0, 99))), *[f"{people[i]}@x.org {names[2 * i + int(rng.integers(0, 2))]}" for i in who]]))
        rows.append((k, "\n".join(lines)))
    rows += [r for r in rows if "kim" in r[1]] * 2 + [(900, None), (901, "")]
    got = {r.term: r.share for r in pii.telling(spark.createDataFrame(rows, DOCS), 0.2).collect()}
    want = brute_telling([t for _, t in rows], 0.2)
    assert len(want) > 5 and got.keys() == want.keys() and all(abs(got[w] - want[w]) < 1e-9 for w in want)


def test_copies_do_not_hide_telling_words(spark):
    telling = [(k, f"note zorblax lives at kim@x.org today {k}") for k in range(4)]
    rows = telling * 4 + [(10 + k, "an ordinary note about nothing today") for k in range(40)]
    docs = spark.createDataFrame(rows, DOCS)
    assert {r.term for r in pii.telling(docs).collect()} >= {"zorblax", "lives"}
    assert all("zorblax" not in r.text for r in pii.sanitise(docs).collect())
    assert pii.spans(docs.limit(0)).count() == pii.sanitise(docs.limit(0)).count() == 0


def test_a_line_of_many_addresses_and_words_makes_few_pairs(spark):
    names = ["".join("abcdefghij"[int(d)] for d in f"{k:04d}") for k in range(2000)]
    rows = [(0, " ".join(f"{n}@x.org {n}q" for n in names))] + [(1 + k, f"ordinary {names[k]}z") for k in range(50)]
    got = {r.term for r in pii.telling(spark.createDataFrame(rows, DOCS)).collect()}
    assert len(got) > 2000 and "ordinary" not in got


def test_words_less_telling_are_generalised(spark):
    rows = [(k, "ask Ferwin or wexley at kim@x.org") for k in range(4)] + [(10 + k, "Ferwin and wexley rest") for k in range(3)] + [(100 + k, "ask or rest at and") for k in range(200)]
    text = {r.doc_id: r.text for r in pii.sanitise(spark.createDataFrame(rows, DOCS)).collect()}
    assert text[0] == "ask <NAME:EMAIL> or <TERM:EMAIL> at <EMAIL>" and text[10] == "<NAME:EMAIL> and <TERM:EMAIL> rest"


# licences


def test_licences(spark):
    rows = [(0, "hello\nReleased under the MIT License.\nbye"), (1, "This work is licensed under the GNU General Public License, version 3."), (2, None), (3, ""), (4, "the driver license of the public house\nwork is under way"), (5, "Licensed under CC BY-NC 4.0."), (0, "hello\nReleased under the MIT License.\nbye")]
    got = sorted((r.doc_id, r.families, r.licensed_paragraphs) for r in license_scan.scan(spark.createDataFrame(rows, DOCS)).collect())
    assert got == [(0, "MIT", "1"), (0, "MIT", "1"), (1, "GPL", "0"), (2, "", ""), (3, "", ""), (4, "", ""), (5, "CC-BY-NC", "0")]
    assert license_scan.scan(spark.createDataFrame([], DOCS)).count() == 0


def test_wrapped_licences(spark):
    gpl = "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation."
    isc = " * Permission to use, copy, modify, and/or distribute this software for\n * any purpose with or without fee is hereby granted, provided that"
    rows = [(0, "a\n \n\n" + gpl), (1, isc), (2, gpl.replace("\n", "\r\n") + "\r\n\r\n" + isc), (3, "Released under the MIT License.\n" + gpl), (4, "free software\n\nyou can redistribute it\n\nunder the terms of the GNU")]
    got = {r.doc_id: (r.families, r.n_licensed, r.licensed_paragraphs) for r in license_scan.scan(spark.createDataFrame(rows, DOCS)).collect()}
    assert got == {0: ("GPL", 1, "3"), 1: ("ISC", 1, "0"), 2: ("GPL,ISC", 2, "0,4"), 3: ("GPL,MIT", 1, "0"), 4: ("", 0, "")}


def test_licences_match_brute_force(spark):
    rng = np.random.default_rng(6)
    model = license_scan.train([text_of(8, k) for k in range(40)])
    weights, bias = model["weights"], np.array(model["bias"])
    paragraphs = [" ".join(w for w in t.split() if rng.random() > drop) for own in license_scan.TEMPLATES.values() for t in own for drop in (0.0, 0.15, 0.3)] + license_scan.NEGATIVE + [text_of(9, k) for k in range(10)]
    want = {}
    for n, text in enumerate(paragraphs):
        grams = set(license_scan.ngrams_of(text))
        z = bias + sum((np.array(weights[g]) for g in grams if g in weights), np.zeros(len(bias)))
        p = np.exp(z - z.max()) / np.exp(z - z.max()).sum()
        family = model["classes"][int(p.argmax())]
        share = max((len(grams & set(license_scan.ngrams_of(t))) / len(set(license_scan.ngrams_of(t))) for t in license_scan.TEMPLATES.get(family, [])), default=0)
        if share >= license_scan.CONFIRM and p.max() >= license_scan.CONFIDENT:
            want[n] = (family, round(float(p.max()), 6))
    docs = spark.createDataFrame([(n, f"{text_of(3, n)}\n\n{t}\n\nend") for n, t in enumerate(paragraphs)], DOCS).withColumn("family", F.lit(1)).withColumn("gram", F.lit("x"))
    rows = license_scan.licensed_paragraphs(docs, model).collect()
    assert len(want) > 60 and {int(r["__key"].split("|")[0]): (r.family, round(r.probability, 6)) for r in rows} == want and {r.paragraph for r in rows} == {2}


def test_needed_words_lose_nothing():
    needed = license_scan.needed_words()
    for own in license_scan.TEMPLATES.values():
        for t in own:
            grams = set(license_scan.ngrams_of(t))
            assert sum(not set(needed) & set(g.split()) for g in grams) < license_scan.CONFIRM * len(grams)


# pages


def test_main_text(spark):
    html = '<!DOCTYPE html><html><head><title>T</title><script>var x="</p>";</script></head><body><nav><ul><li><a href="/a">Home</a></li></ul></nav><div class="ad">Buy &amp; save</div><article><h1>Title &eacute;</h1><p>First  paragraph\nof the   story with words enough.<p>Second one &lt;here&gt; goes on for a while.</article><div class="comments"><p>Great post!</p></div><footer>&copy; site</footer></body></html>'
    rows = [(1, "u", html), (2, "u", None), (3, "u", ""), (4, "u", "<article><p>cut off <b>in the middle of a sentence that goes on"), (1, "u", html)]
    got = {r.page_id: (r.text, r.n_chars) for r in html_blocks.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    want = "Title é\nFirst paragraph of the story with words enough.\nSecond one <here> goes on for a while."
    assert got[1] == (want, len(want)) and got[2] == ("", 0) and got[3] == ("", 0) and got[4][0].startswith("cut off")


def test_visible_text_stays():
    texts = lambda html: [b[0] for b in html_blocks.blocks(html)]
    assert texts("<head><title>T</title><meta x><p>Article <b>one</b><p>two") == ["Article one", "two"]
    assert texts("<html><head><title>T</title><template><p>no</p></template>\n</head><p>yes") == ["yes"]
    assert texts("<head><style>a</style>bare text") == ["bare text"]
    assert texts("<p>where <math><mi>x</mi><mo>=</mo><mn>2</mn><annotation>tex</annotation></math> holds</p>") == ["where x=2 holds"]
    for inside in ("<svg><title>t</title><text>no</text></svg>", "<script>no</script>", "<template><p>no</p></template>", "<object><p>no</p></object>", "<style>no</style>"):
        assert texts(f"<div>one {inside}line</div><p>one {inside}line<p>next") == ["one line", "one line", "next"]


def test_every_path_element_and_class_part_counts():
    slot = html_blocks._step("div", ' class="sidebar"')[-1]
    row = lambda html: html_blocks.vectors(html_blocks.blocks(html))[0]
    page = lambda mark: f"<body><div><div><div{mark}><div><div><ul><li><a><span><b>text"
    assert row(page(' class="sidebar"'))[slot] > row(page(""))[slot]
    assert slot in html_blocks._step("div", ' class="aa bb cc dd ee ff gg hh ii sidebar"')
    flat, long = "<div>" * 9 + "text", "<div>" * 3000 + "text"
    assert np.isfinite(row(long)).all() and row(long)[html_blocks._step("div", "")[0]] > row(flat)[html_blocks._step("div", "")[0]]


def test_malformed_pages_take_linear_time():
    import time

    for page in ("<a" * 500_000, "a < b <c " * 110_000, "<div><p>x" * 110_000, "<a '" * 250_000, '<a b="' * 150_000, "<title>" * 140_000, "<!" * 500_000, "<script " * 120_000, '<a "b>" <i c=\'' * 60_000, "<table><tr><td>" * 60_000 + "y"):
        began = time.process_time()
        found = html_blocks.blocks(page)
        assert time.process_time() - began < 5, page[:20]
        assert all(t for t, _, _ in found)
    texts = lambda html: [b[0] for b in html_blocks.blocks(html)]
    assert texts("a < b <c d") == ["a < b <c d"] and texts("<p don't>it's <b title='x > y'>bold</b>") == ["it's bold"]
    assert texts('<p class="x>one<p>two') == ["one", "two"] and texts("x<!-- a > b -->y<![CDATA[z]]>w<?pi?>v") == ["xywv"]


def test_long_pages_are_labelled_alike_in_parts(monkeypatch):
    model = html_blocks.fitted()
    pages = [html_blocks.blocks(html_blocks.PageMaker(k).page()[0]) for k in range(20)]
    whole = model.label(pages)
    monkeypatch.setattr(html_blocks, "BATCH_BLOCKS", 5)
    assert all((a == b).all() for a, b in zip(whole, model.label(pages), strict=True))


#: Pages of layouts that the generator does not make: (html, text of the article).
OUTSIDE = [
    ("<body><table><tr><td class=nav><a href=/>Index</a><br><a href=/b>Books</a></td><td><h1>The old mill</h1><p>The mill by the river was built of grey stone long ago.</p><p>It has stood empty since the war, and nobody goes there now.</p></td></tr></table></body>", ["The old mill", "The mill by the river was built of grey stone long ago.", "It has stood empty since the war, and nobody goes there now."]),
    ("<html><body><div class='top-navigation'><a href='/'>Start</a><a href='/m'>Map</a></div><main id='story'><h2>Rain</h2><p>It rained for nine days, and the fields stood under water.</p><blockquote>Nobody had seen such rain before.</blockquote></main><div id='site-footer'>All rights reserved</div></body></html>", ["Rain", "It rained for nine days, and the fields stood under water.", "Nobody had seen such rain before."]),
    ("<body><header><h1>Evening News</h1></header><article><header><h1>Bridge opened</h1></header><section><p>The new bridge was opened on Monday by the mayor of the town.</p><p>Hundreds of people came to walk over it.</p></section></article><aside><h3>More</h3><ul><li><a href=a>Weather</a><li><a href=b>Sports</a></ul></aside></body>", ["Bridge opened", "The new bridge was opened on Monday by the mayor of the town.", "Hundreds of people came to walk over it."]),
    ("<body><div class=cookie-banner><p>We use cookies.</p><button>Accept</button></div><div class=page><div class=text><p>A first paragraph that tells of the journey north.</p><p>A second one tells of the way back home.</p></div><div class=comments-area><p>Nice!</p></div></div></body>", ["A first paragraph that tells of the journey north.", "A second one tells of the way back home."]),
    ("<body><nav role=navigation><ol><li><a href=x>Home</a></li><li><a href=y>Recipes</a></li></ol></nav><article><h1>Bread</h1><ol><li>Mix the flour with water and a little salt.</li><li>Let it rest until the evening.</li></ol><div class='ad-box'>Buy our oven today</div><p>Bake it in a hot oven for an hour.</p></article><footer><p>Contact us</p></footer></body>", ["Bread", "Mix the flour with water and a little salt.", "Let it rest until the evening.", "Bake it in a hot oven for an hour."]),
]


def test_blocks_of_layouts_outside_the_generator():
    model = html_blocks.fitted()
    right = total = 0
    for html, want in OUTSIDE:
        found = html_blocks.blocks(html)
        marks = model.label([found])[0]
        right += sum(m == (b[0] in want) for b, m in zip(found, marks.tolist(), strict=True))
        total += len(found)
    assert right >= 0.9 * total, (right, total)


def test_main_text_of_an_empty_table_and_clashing_columns(spark):
    pages = spark.createDataFrame([(1, "u", "<article><p>One sentence of the article stands here.</article>")], "page_id long, url string, html string").withColumn("text", F.lit(1)).withColumn("n_chars", F.lit("x"))
    assert html_blocks.main_text(pages).columns == ["page_id", "url", "text", "n_chars"] and html_blocks.main_text(pages).first().n_chars == 40
    assert html_blocks.main_text(pages.limit(0)).count() == 0


# language and quality


def test_language(spark):
    rows = [(k, t, y) for k in range(60) for t, y in [(f"the cat and the dog number {k}", "en"), (f"der Hund und die Katze Nummer {k}", "de")]]
    rows = [(n, t, y) for n, (_, t, y) in enumerate(rows)] + [(900, None, "en"), (901, "", "en"), (902, "123 !!", "de"), (903, "the dog", None), (904, "\u00b2 \u00bd \u2460 \u0967_", None), (905, "the cat and the dog " * 20_000, None), (903, "the dog", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit("x"))
    got = {r.doc_id: r for r in langid.identify(docs).collect()}
    assert len(got) == len(rows) - 1 and langid.identify(docs).count() == len(rows) and langid.identify(docs.limit(0)).count() == 0
    assert all((got[k].lang_pred, got[k].score) == ("und", 0.0) for k in (900, 901, 902, 904)) and got[903].lang_pred == got[905].lang_pred == "en"
    assert np.mean([got[n].lang_pred == y for n, _, y in rows[:120]]) > 0.97
    assert all(got[n].held_out == (zlib.crc32(str(n).encode()) % 5 == 0) for n in got)
    assert {r.lang_pred for r in langid.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_quality(spark):
    good = [(k, f"A fine sentence about {text_of(30, k)}. Another one follows here.") for k in range(80)]
    bad = [(100 + k, " ".join(w.upper() + "!!" for w in text_of(30, k).split())) for k in range(80)]
    docs = spark.createDataFrame(good + bad + [(999, None), (998, "")], DOCS).withColumn("quality", F.lit(0))
    labels = spark.createDataFrame([(k, 1, 0) for k, _ in good] + [(k, 0, 0) for k, _ in bad] + [(None, 1, 1)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality_knn.classify(docs, labels).collect()}
    assert all(got[k].predicted == 1 for k, _ in good) and all(got[k].predicted == 0 for k, _ in bad) and 0 <= got[999].score <= 1
    kept = quality_knn.keep_good(docs, labels)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} - {998, 999} == {k for k, _ in good}
    assert {r.score for r in quality_knn.classify(docs, labels.limit(0)).collect()} == {0.5}
    again = quality_knn.classify(docs.union(docs), labels).collect()
    assert len(again) == 2 * len(got) and all(abs(r.score - got[r.doc_id].score) < 1e-6 for r in again)
    assert quality_knn.classify(docs.limit(0), labels).count() == 0 and {r.score for r in quality_knn.classify(docs, labels.limit(0)).collect()} == {0.5}
    long = spark.createDataFrame([(5000, (good[0][1] + " ") * 3000), (5001, (bad[0][1] + " ") * 3000)], DOCS).withColumn("quality", F.lit(0))
    assert {r.doc_id: r.predicted for r in quality_knn.classify(docs.union(long), labels).where("doc_id >= 5000").collect()} == {5000: 1, 5001: 0}


def test_votes_match_brute_force_and_ties_go_to_the_earlier_row():
    rows = [((text_of(20, k) if k % 2 else text_of(20, k).upper()).encode(), k % 2) for k in range(40)]
    rows = rows + rows[:20]
    model = quality_knn.fit(rows)
    counts = np.stack([quality_knn.terms(text_of(15, 900 + k).encode()) for k in range(30)] + [quality_knn.terms(rows[k][0]) for k in range(10)])
    got = quality_knn.vote(model, counts.copy())
    latent = quality_knn.unit(quality_knn.weigh(counts.copy(), model["idf"]) @ model["basis"])
    for v, s in zip(latent, got, strict=True):
        cosine = [round(float(v @ w), 6) for w in model["vectors"]]
        near = sorted(range(len(rows)), key=lambda k: (-cosine[k], k))[: quality_knn.NEIGHBOURS]
        weight = [max(cosine[k], 1e-3) ** quality_knn.POWER for k in near]
        assert abs(s - sum(w * rows[k][1] for w, k in zip(weight, near, strict=True)) / sum(weight)) < 2e-3


def test_quality_held_out(spark):
    """Accuracy on labelled rows of the fold that is never learned from."""
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{n}.parquet") for n in ("documents", "labels"))
    rows = quality_knn.classify(docs, labels).join(labels.select("doc_id", "quality"), "doc_id").where("held_out").collect()
    assert len(rows) > 50 and np.mean([r.predicted == r.quality for r in rows]) > 0.85


def test_language_held_out(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out and lang is not null and lang_pred <> 'und'").collect()
    assert len(rows) > 100 and np.mean([r.lang_pred == r.lang for r in rows]) > 0.95


# tokens and pieces


def model(name):
    return pytest.importorskip("latticegraph._tokenizer_assets").path(name)


ODD = [None, "", " ", "  a  b\n\n c \t d  ", "don't  'll <|endoftext|> x", "é è　 z \r\n y", "日本語 😀", "▁▁x ▁", "a" * 3000, "\x1c a", "x\ny z\n"]


def test_token_files(spark):
    from tokenizers import Tokenizer

    path = model("byte_bpe_50k.json")
    rows = [(k * 3 % 17, t) for k, t in enumerate(ODD)] + [(None, "null id"), (3, "again")]
    docs = spark.createDataFrame(rows, DOCS)
    folder = token_files.write(docs, path)
    got = token_files.read(spark, folder).orderBy("start").collect()
    plain = Tokenizer.from_file(path)
    at = 0
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    for r, (i, t) in zip(got, order, strict=True):
        ids = np.array([*plain.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    assert token_files.read(spark, token_files.write(docs.limit(0), path)).count() == 0


def test_special_tokens_in_a_text_have_their_own_id():
    encoder = token_files.encoder_of(model("byte_bpe_50k.json"))
    got = [np.frombuffer(x, encoder.dtype).tolist() for x in encoder.encode(["x <|endoftext|> y", "x y"])]
    assert got == [[87, 220, 50256, 331], [87, 331]]


def test_pieces(spark):
    words = piece_sampler.vocabulary(model("piece_bpe_32k.model"))
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(ODD)] + [(None, "null id")], DOCS).withColumn("n_pieces", F.lit("x"))
    rows = piece_sampler.encode(docs, model("piece_bpe_32k.model")).collect()
    assert len(rows) == 12 and all(r.round_trip for r in rows)
    assert piece_sampler.encode(docs.limit(0), model("piece_bpe_32k.model")).count() == 0
    full = piece_sampler.with_pieces(docs, model("piece_bpe_32k.model"))
    assert full.columns == [*docs.columns, "piece_ids"]
    back = {r.doc_id: r.text for r in piece_sampler.decoded(full, model("piece_bpe_32k.model")).collect()}
    assert all(back[k] == (t or "") for k, t in enumerate(ODD))
    a = piece_sampler.sample(["some text here"], ["k"], words)[0]
    b = piece_sampler.sample(["other", "some text here"], ["z", "k"], words)[1]
    assert (a == b).all()


def test_pieces_of_texts_without_spaces():
    import time

    words = piece_sampler.vocabulary(model("piece_bpe_32k.model"))
    rng = np.random.default_rng(1)
    chinese = "".join(map(chr, rng.integers(0x4E00, 0x5200, 340_000).tolist()))  # a megabyte
    encoded = "".join("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/"[k] for k in rng.integers(0, 64, 300_000).tolist())
    for text in (chinese, encoded, "a" * 200_000):
        began = time.process_time()
        alone = piece_sampler.sample([text], ["k"], words)[0]
        assert time.process_time() - began < 10
        assert piece_sampler.decode(alone.tolist(), words) == text
        beside = piece_sampler.sample([text_of(50), text], ["z", "k"], words)[1]
        assert (alone == beside).all()


def test_blocks_and_groups_give_what_single_steps_give(monkeypatch):
    words = piece_sampler.vocabulary(model("piece_bpe_32k.model"))
    text = "".join("abcdefghij"[k] for k in np.random.default_rng(2).integers(0, 10, 40_000).tolist())
    blocks = piece_sampler.sample([text], ["k"], words)[0]
    monkeypatch.setattr(piece_sampler, "LONG", 1 << 30)
    assert (blocks == piece_sampler.sample([text], ["k"], words)[0]).all()
    many = [text_of(40, k) for k in range(50)]
    whole = piece_sampler.sample(many, [str(k) for k in range(50)], words)
    monkeypatch.setattr(piece_sampler, "GROUP", 100)
    assert all((a == b).all() for a, b in zip(whole, piece_sampler.sample(many, [str(k) for k in range(50)], words), strict=True))
    long = piece_sampler.sample([text], ["k"], words)[0]
    assert piece_sampler.decode(long.tolist(), words) == text


def test_sampled_segmentations_follow_their_weights():
    words = piece_sampler.vocabulary(model("piece_bpe_32k.model"))

    def every(s):
        if not s:
            return [((), 0.0)]
        out = []
        for n in range(1, len(s) + 1):
            at = int(words.find(words._hashes([s[:n]]))[0])
            if at >= 0 and words.ids[at] >= 0:
                out += [((int(words.ids[at]), *r), w + words.weight[at]) for r, w in every(s[n:])]
        return out

    all_of = every(" the")
    total = sum(np.exp(w) for _, w in all_of)
    drawn = piece_sampler.sample([" the"] * 8000, [str(k) for k in range(8000)], words)
    for pieces, w in all_of:
        share = np.mean([tuple(x.tolist()) == pieces for x in drawn])
        assert abs(share - np.exp(w) / total) < 0.02
