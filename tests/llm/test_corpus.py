import hashlib
import os
import re
import zlib

import numpy as np
from relmine import _tokenizer_assets as P
import pytest

from relmine.llm import bpe, components, decontam, folds, langid, matroska, ngram_join, pii, quality, queries, substring, toxicity, url_filter, vec

SCHEMA = "doc_id long, text string, lang string, chunk string, id int"
PATH = P.path("byte_bpe_50k.tiktoken")
r = np.random.default_rng(1)
VOCABULARY = [f"w{i}" for i in range(300)]


def prose(n):
    return " ".join(r.choice(VOCABULARY, n))


BASE = prose(80)
TEXTS = [BASE, BASE, BASE + " one two three", prose(40) + " " + BASE[:150], None, "", " \n\t", "a", "one two", prose(3000), prose(60), "Á é 漢字 🙂 " * 30]
DOCS = [(i, t, "en", "clash", 1) for i, t in enumerate(TEXTS)] + [(None, BASE, None, None, None), (1, BASE, "en", "clash", 1)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(DOCS, SCHEMA).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def brute_repeats(rows, width=13):
    own = [(i, (t or "").encode().split()) for i, t in rows]
    first = {}
    for i, w in own:
        for a in range(len(w) - width + 1):
            if i is not None:
                key = tuple(w[a : a + width])
                first[key] = min(first.get(key, i), i)
    out = []
    for i, w in own:
        gone = set()
        for a in range(len(w) - width + 1):
            if i is not None and first[tuple(w[a : a + width])] < i:
                gone |= set(range(a, a + width))
        out.append((i, len(w), len(gone), b" ".join(x for j, x in enumerate(w) if j not in gone).decode()))
    return out


def by_text(rows):
    return sorted(rows, key=repr)


def test_repeats_go_as_brute_force_says(docs, empty):
    got = [tuple(x) for x in substring.remove_repeats(docs).collect()]
    assert by_text(got) == by_text(brute_repeats([(d[0], d[1]) for d in DOCS]))
    assert substring.remove_repeats(empty).count() == 0


def brute_groups(rows, n, threshold):
    sets = {}
    for i, t in rows:
        w = re.sub(r"[A-Z]", lambda m: m[0].lower(), t or "").encode().split()
        sets[i] = {tuple(w[a : a + n]) for a in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())
    root = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                both, either = len(sets[a] & sets[b]), len(sets[a] | sets[b])
                if both and 100 * both >= threshold * either and root[a] != root[b]:
                    root[a] = root[b] = min(root[a], root[b])
                    changed = True
    return {i: (len(sets[i]), root[i]) for i in sets}


def near(rows):
    base = prose(90).split()
    out = [(i, " ".join(w if r.random() > 0.02 else "x" + str(r.integers(9)) for w in base)) for i in range(100, 100 + rows)]
    return out + [(300 + i, " ".join(base[:20]) + " " + prose(8)) for i in range(20)]


@pytest.mark.parametrize("classes", [((64, 2), (4096, 3)), ((4, 2), (16, 3))])
def test_join_finds_the_links_of_brute_force(spark, docs, empty, monkeypatch, classes):
    monkeypatch.setattr(ngram_join, "CLASSES", classes)
    rows = [(d[0], d[1]) for d in DOCS[:-2]] + near(40)
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_groups(rows, 4, 85)
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in ngram_join.similar(frame, 4, 85).collect()} == want
    monkeypatch.setattr(ngram_join, "CLUSTER", 4)
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in ngram_join.similar(frame, 4, 85).collect()} == want
    if classes[0][0] == 64:
        assert ngram_join.similar(docs, 4, 85).where("doc_id is null and component_id is null").count() == 1
        assert ngram_join.similar(empty, 4, 85).count() == 0


def test_blocks_of_clusters(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "BLOCK_SETS", 8)
    rows = near(30)
    found = ngram_join.similar(spark.createDataFrame(rows, "doc_id long, text string"), 4, 85).collect()
    assert {x.doc_id: (x.n_shingles, x.component_id) for x in found} == brute_groups(rows, 4, 85)


def test_components(spark):
    pairs = spark.createDataFrame([(i, i + 1) for i in range(20)] + [(50, 40), (40, 50), (7, 7)], "a long, b long")
    got = {x.node: x.component for x in components.connected(pairs).collect()}
    assert got == {i: 0 for i in range(21)} | {40: 40, 50: 40}


def test_few_pairs_are_joined_up_in_one_task_and_rounds_say_the_same(spark, monkeypatch):
    own = np.random.default_rng(3)
    pairs = spark.createDataFrame([(int(a), int(b)) for a, b in own.integers(-300, 300, (250, 2))] + [(i, i + 1) for i in range(1000, 1200)], "a long, b long")

    def jobs(group):
        spark.sparkContext.setJobGroup(group, "")
        got = {x.node: x.component for x in components.connected(pairs).collect()}
        spark.sparkContext.setJobGroup("rest", "")
        return got, len(spark.sparkContext.statusTracker().getJobIdsForGroup(group))

    few, cost = jobs("few")
    assert cost <= 8, cost
    monkeypatch.setattr(components, "IN_ONE_TASK", 0)
    assert jobs("rounds")[0] == few and few[1200] == 1000
    assert components.connected(pairs.limit(0)).count() == 0
    monkeypatch.undo()
    assert components.connected(pairs.limit(0)).count() == 0


def test_bpe_is_the_library_and_turns_back(docs, empty):
    enc = bpe.coder(PATH, P.PATTERN)
    tokens = bpe.encode(docs, PATH, P.PATTERN, chunk=64)
    for x in tokens.join(docs, "doc_id").collect():
        assert x.ids == enc.encode_ordinary(x.text or "")
    for x in bpe.decode(tokens, PATH, P.PATTERN).join(docs, "doc_id").collect():
        assert bytes(x.decoded) == (x.text or "").encode()
    for x in bpe.digests(tokens, PATH, P.PATTERN).join(docs, "doc_id").collect():
        ids = enc.encode_ordinary(x.text or "")
        assert x.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest() and x.n_tokens == len(ids)
    assert bpe.encode(empty, PATH, P.PATTERN).count() == 0
    for odd in ("x" * 5000, "  a  b " * 900, "\n\n \t" * 900 + "it's 12 ***" * 90):
        assert bpe.encode_text(odd, PATH, P.PATTERN, 50, 20).tolist() == enc.encode_ordinary(odd)


def test_matroska_round_trip_and_lacing(docs, empty):
    for x in matroska.digests(matroska.features(matroska.store(docs))).join(docs, "doc_id").collect():
        raw = matroska.padded((x.text or "").encode())
        assert x.payload_bytes == len(raw) and x.payload_sha256 == hashlib.sha256(raw).hexdigest() and x.tail_crc32 == zlib.crc32(raw[-32:])
    assert matroska.store(empty).count() == 0
    for lacing in range(4):
        raw = r.bytes(576 * 300)
        data = matroska.mux(raw, lacing=lacing, per_block=1 if lacing == 0 else 8)
        found = matroska.parse(data)
        assert b"".join(data[p[2] : p[3]] for p in found["packets"]) == raw and len(found["cues"]) == found["clusters"]
    frames = [r.bytes(int(n)) for n in r.integers(1, 900, 6)]
    for lacing in (matroska.XIPH, matroska.EBML_LACE):
        body = matroska.lace(frames, lacing)
        assert [body[a:b] for a, b in matroska.unlace(body, 0, len(body), lacing)] == frames
    assert matroska.parse(data[:5000])["packets"] and not matroska.parse(None)["packets"] and not matroska.parse(b"\x00junk")["packets"]


def test_rules_on_urls(spark):
    rows = [(1, "http://www.example.com/en/71?x"), (2, "http://Example.COM/en/5"), (3, "https://a.example.net/de/8#t"), (4, "x://b.net/de/1"), (5, "x://z.org/es/"), (6, "no url"), (7, None), (8, "http://notexample.com.evil/en/7"), (None, "")]
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    got = {x.page_id: tuple(x)[1:5] for x in url_filter.judge(spark.createDataFrame(rows, "page_id long, url string"), labels, queries.RULES).collect()}
    assert got[1] == ("www.example.com", "/en/71", "example.com/en/7", "allow") and got[2] == ("example.com", "/en/5", "com/en/", "block")
    assert got[3][2:] == ("example.net/de/8", "block") and got[4][2:] == ("net/de/", "allow") and got[5][2:] == ("org/es/", "block")
    assert got[6] == got[7] == got[None] == ("", "", None, "allow") and got[8][2:] == (None, "allow")


def test_bad_hosts_are_blocked_and_small_ones_are_shrunk(spark):
    pages = [(i, "http://spam.bad.com/x") for i in range(60)] + [(100 + i, "http://fine.good.com/") for i in range(60)] + [(900, "http://one.good.com/")]
    labels = [(i, 0) for i in range(60)] + [(100 + i, 1) for i in range(60)] + [(900, 0)]
    got = url_filter.judge(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(labels, "doc_id long, quality int"), [])
    said = {x.host: x.verdict for x in got.collect()}
    assert said == {"spam.bad.com": "block", "fine.good.com": "allow", "one.good.com": "allow"}


def test_surrogates():
    text = "Mr. John Smith wrote to ann.b@mail.example.com and ANN.B@mail.example.com from 10.1.2.3, +1 (212) 555-0100, 4111 1111 1111 1111, ssn 123-45-6789."
    new, n = pii.rewrite(text)
    assert n == 7 and not any(x in new for x in ("Smith", "ann.b", "10.1.2.3", "555-0100", "4111 1111", "123-45-6789"))
    assert new == pii.rewrite(text)[0] and pii.rewrite(text, b"other")[0] != new
    card = re.sub(" ", "", re.search(r"(?:\d{4} ){3}\d{4}", new)[0])
    assert pii._luhn(card[:-1]) == int(card[-1]) and re.search(r"10\.\d+\.\d+\.\d+", new)
    assert pii.rewrite("plain words") == ("plain words", 0) and pii.rewrite(None) == (None, 0)
    assert len({pii.permuted(f"{i:03d}", "0123456789", b"k", "t") for i in range(1000)}) == 1000


@pytest.mark.parametrize("entity", ["(Maria Schmidt)", '"John Weber"', "contact:Anna Koch", "password: correct-horse-battery", "my key sk-abcdefghijklmnopqrst", "cafe" * 8, "FACE" * 8, "+٤٤ (٢٠) ٧٩٤٦ ٠٩٥٨", "٤١١١ ١١١١ ١١١١ ١١١١", "١٠.١.٢.٣"])
def test_entities_are_found_whatever_else_the_text_holds(entity):
    alone, beside = pii.find(entity), pii.find("Mr. X, 7 @ " + entity)
    assert alone and [(e[2], e[3]) for e in alone] == [(e[2], e[3]) for e in beside[-len(alone) :]]
    new, n = pii.rewrite(entity)
    assert n == len(alone) and all(e[3] not in new for e in alone)
    assert entity.isascii() or not any(c.isascii() and c.isdecimal() for c in new)


def test_surrogates_stay_apart(spark):
    names = [f"{a} {b}" for a in pii.GIVEN["f", "latin"][:12] for b in "Smith Jones Taylor Brown Wilson Evans Walker Wright Hughes Green Carter Foster".split()]
    rows = [(i, f"Mrs. {n} came.") for i, n in enumerate(names)] + [(900, None), (901, ""), (902, "nothing here")]
    out = {x.doc_id: x.text for x in pii.pseudonymise(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    made = [out[i][5:-6] for i in range(len(names))]
    assert len(set(made)) == len(names) and not set(made) & set(names)
    assert out[900] is None and out[901] == "" and out[902] == "nothing here"


def test_names_beyond_the_lists_keep_their_type(spark):
    families = [f"Q{a}{b}l" for a in "aeiou" for b in ("rt", "nd", "lk", "mp", "st", "ck", "pf", "gn", "bl", "tz", "rk")]
    names = [("Mr.", n) for n in families] + [("Sra", n) for n in families] + [("Mr.", n) for n in pii.GIVEN["m", "latin"]]
    names += [("Herr", "Кот" + c) for c in "абвгдежзиклмно"] + [("Frau", "Λύκ" + c) for c in "αβγδεζηθικλ"]
    mails = [f"{c}@x.org" for c in "abcdefghijklmnopqrstuvwxyz"]
    rows = [(i, f"{t} {n} came") for i, (t, n) in enumerate(names)] + [(900 + i, "to " + m) for i, m in enumerate(mails)]
    out = {x.doc_id: x.text for x in pii.pseudonymise(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    made = [out[i][len(t) + 1 : -5] for i, (t, _) in enumerate(names)]
    assert all(m.isalpha() and m.istitle() and pii.script(m) == pii.script(n) for m, (_, n) in zip(made, names, strict=True))
    for title in ("Mr.", "Sra", "Herr", "Frau"):
        own = [m for m, (t, _) in zip(made, names, strict=True) if t == title]
        assert len(set(own)) == len(own) and not set(own) & {n for t, n in names if t == title}
    sent = [out[900 + i][3:] for i in range(26)]
    assert len(set(sent)) == 26 and not set(sent) & set(mails) and all(re.fullmatch(r"[a-z]+@[a-z]\.org", m) for m in sent)


def test_benchmark_passages_are_found(spark):
    items = [(i, prose(35)) for i in range(30)] + [(99, None), (98, "")]
    words = [f"z{i}" for i in range(2000)]
    clean = [(i, " ".join(r.choice(words, 200))) for i in range(60)]
    hit = []
    for i in range(15):
        w = items[i][1].split()
        w[5], w[20] = "changed", "other"
        hit.append((1000 + i, " ".join(r.choice(words, 70)) + " " + " ".join(w) + " " + " ".join(r.choice(words, 90))))
    docs = spark.createDataFrame(clean + hit + [(2000, None), (2001, "")], "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = {(x.doc_id, x.item_id) for x in decontam.matches(docs, bench).collect()}
    assert found == {(1000 + i, i) for i in range(15)}
    assert decontam.decontaminate(docs, bench).count() == docs.count() - 15
    assert decontam.matches(docs, bench.limit(0)).count() == 0


def test_a_passage_that_many_copies_hold_is_found_everywhere(spark):
    rare = [f"u{i}" for i in range(4000)]
    item = prose(30)
    hot = " ".join(r.choice(rare, 40)) + " " + item + " " + " ".join(r.choice(rare, 60))
    rows = [(i, hot) for i in range(40)] + [(100 + i, " ".join(r.choice(rare, 120))) for i in range(80)]
    rows += [(300 + i, " ".join(r.choice(rare, 50 * i)) + " " + item + " " + " ".join(r.choice(rare, 100))) for i in range(3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = {x.doc_id for x in decontam.matches(docs, spark.createDataFrame([(1, item)], "item_id long, text string")).collect()}
    assert found == {*range(40), 300, 301, 302}


def brute_holds(item, text):
    """Whether the text holds the item by the documented checks (without an answer), at any of its passages."""
    q, w = item.split(), text.split()
    margin = 8 + max(0, len(q) - 32)
    for p in range(0, len(w), 16):
        near = w[max(0, p - margin) : p + 48 + margin]
        if len(q) < 12:
            hit = any(near[i : i + len(q)] == q for i in range(len(near) - len(q) + 1))
        else:
            hit = decontam.lcs(q, near) >= 0.6 * len(q) and len(set(q) & set(near)) >= 0.5 * len(set(q))
        if hit:
            return True
    return False


def test_items_of_all_lengths_and_paraphrases_are_found(spark):
    rare, common = [f"u{i}" for i in range(4000)], [f"c{i}" for i in range(60)]
    items = [(n, " ".join(r.choice(common, n))) for n in (*range(2, 13), 15, 16, 17, 18, 40, 60)]
    rows = [(i, " ".join(r.choice(common, 150))) for i in range(60)]
    for n, item in items:
        around = lambda k: " ".join(r.choice(rare, k))
        w = item.split()
        rows.append((1000 + n, f"{around(90 + n)} {item} {around(60)}"))
        rows.append((2000 + n, f"{around(90 + n)} {' '.join(x if j % 3 else 'changed' for j, x in enumerate(w))} {around(60)}"))
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    want = {(d, n) for d, t in rows for n, item in items if brute_holds(item, t)}
    assert {(1000 + n, n) for n, _ in items} <= want and len([d for d, _ in want if d >= 2000]) > 4
    got = {(x.doc_id, x.item_id) for x in decontam.matches(docs, bench).collect() if x.lcs >= 0.6}
    assert got == want


def test_toxic_and_clean(spark):
    toxic = [(i, prose(30) + " you blorf idiot " + prose(5)) for i in range(150)]
    clean = [(1000 + i, prose(40)) for i in range(300)]
    docs = spark.createDataFrame(toxic + clean + [(5000, None), (5001, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1) for i, _ in toxic] + [(i, 0) for i, _ in clean], "doc_id long, toxic int")
    out = folds.held_out()
    model = toxicity.fit(docs.where(~out), labels.where(~out))
    got = toxicity.score(docs, model).where(out | (F_id() >= 5000)).collect()
    assert all((x.score >= 0.7) == (x.doc_id < 1000) for x in got)
    assert toxicity.fit(docs, labels.limit(0)).share == 0.0


def F_id():
    from pyspark.sql import functions as F

    return F.col("doc_id")


def test_isotonic_never_falls():
    s, y = r.random(500), r.integers(0, 2, 500)
    xs, ys = toxicity.isotonic(s, y)
    assert (np.diff(ys) >= 0).all() and (np.diff(xs) >= 0).all()


def test_languages_of_mixed_texts(spark):
    words = {"aa": [f"ba{x}ka" for x in "aeiou"], "bb": [f"zu{x}lo" for x in "aeiou"]}
    text = lambda lang, n: " ".join(r.choice(words[lang], n))
    rows = [(i, text("aa" if i % 2 else "bb", 30), "aa" if i % 2 else "bb") for i in range(80)]
    model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    docs = spark.createDataFrame([(1, text("aa", 20)), (2, text("bb", 20)), (3, text("aa", 30) + " " + text("bb", 10)), (4, None), (5, "12 !?"), (6, "")], "doc_id long, text string")
    got = {x.doc_id: x for x in langid.predict(docs, model).collect()}
    assert [got[i].lang_pred for i in range(1, 7)] == ["aa", "bb", "aa", "und", "und", "und"]
    assert got[3].n_langs == 2 and abs(got[3].score - 0.75) < 0.05 and got[1].n_langs == 1


def test_quality_keeps_prose(spark):
    good = [(i, " ".join(f"The {w} and the word of it is." for w in r.choice(VOCABULARY, 12))) for i in range(200)]
    bad = [(1000 + i, " ".join(w + "$$$" for w in r.choice(VOCABULARY, 60))) for i in range(30)]
    docs = spark.createDataFrame(good + bad, "doc_id long, text string")
    got = {x.doc_id: x.keep for x in quality.score(docs, quality.fit(docs)).collect()}
    assert all(got[i] == (i < 1000) for i in got)
    assert quality.score(docs.limit(0), quality.fit(docs.limit(0))).count() == 0


def test_the_scorer_is_not_fitted_on_the_driver(spark, monkeypatch):
    rows = [(i, f"The {w} and the word of it is." * 9 if i % 3 else "$$$ %%% ### " * (9 + i)) for i, w in enumerate(VOCABULARY[:60])]
    docs = spark.createDataFrame([*rows, (0, "another text of an id"), (None, "left out"), (7, None)], "doc_id long, text string")
    here, fit_linear = os.getpid(), quality.fit_linear

    def elsewhere(x, p):
        assert os.getpid() != here
        return fit_linear(x, p)

    monkeypatch.setattr(quality, "fit_linear", elsewhere)
    model = quality.fit(docs)
    sample = sorted((i, quality.hashed([(t or "").encode()]).astype(np.float16).tobytes(), t) for i, t in [*rows, (0, "another text of an id"), (7, None)])
    x = np.array([np.frombuffer(s[1], np.float16) for s in sample]).astype(np.float32)
    p = model.label.posterior(quality.votes(quality.rates([(s[2] or "").encode() for s in sample])))
    weight, bias = fit_linear(x, p)
    assert np.allclose(model.weight, weight, atol=1e-4) and abs(model.bias - bias) < 1e-4 and model.weight.any()


def test_a_text_scores_the_same_beside_any_other():
    texts = [prose(30).encode(), None, b"", BASE.encode(), b"x", BASE.encode()]
    alone = np.concatenate([quality.hashed([t]) for t in texts])
    assert (quality.hashed(texts) == alone).all() and (quality.hashed(texts[::-1]) == alone[::-1]).all()


def test_words_are_split_at_ascii_space_only():
    w = vec.Words([b"a\xc2\xa0b c\x0bd", None])
    assert [bytes(w.buf[a:b]) for a, b in zip(w.start, w.end, strict=True)] == [b"a\xc2\xa0b", b"c", b"d"] and w.ptr.tolist() == [0, 3, 3]
