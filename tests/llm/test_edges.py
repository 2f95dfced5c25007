"""Edges of the corpus operators: long texts, clashing columns, repeated and missing ids, malformed files, many entities."""

import random

from relmine import _tokenizer_assets as P
import pytest

from relmine.llm import bpe, decontam, matroska, ngram_join, pii, quality, toxicity

PATH = P.path("byte_bpe_50k.tiktoken")
CLASH = "doc_id long, text string, _text string, _hit int, id int, row int, mark int, quality_score double, again string"


def clashing(spark, rows):
    return spark.createDataFrame([(i, t, "x", 1, 2, 3, 4, 0.5, "y") for i, t in rows], CLASH)


def odd_text(r, n):
    alphabet = ["a", "b", " ", "  ", "\n", "'s", "1", "é", "漢", "*", "🙂", "\t", "x" * 30, " word", " " * 9, "'re"]
    return "".join(r.choice(alphabet[: r.randint(2, len(alphabet))]) for _ in range(n))


def test_groups_of_chunks_give_the_library_s_ids():
    r, enc, lib = random.Random(1), bpe.coder(PATH, P.PATTERN), bpe._library(PATH, P.PATTERN)
    for _ in range(600):
        text = odd_text(r, r.randint(0, 300))
        chunk, overlap, group = r.choice([20, 50, 64]), r.choice([5, 10, 19]), r.choice([1, 2, 5])
        size = chunk * group
        parts = [bpe.encode_part(text[a : a + size + overlap], min(size, len(text) - a), a == 0, a + size >= len(text), lib, P.PATTERN, chunk, overlap) for a in range(0, len(text), size)]
        assert bpe.join_parts(parts, lib).tolist() == enc.encode_ordinary(text) == bpe.encode_text(text, PATH, P.PATTERN, chunk, overlap).tolist()


def test_long_texts_are_dealt_to_tasks_and_joined(spark):
    r, enc = random.Random(2), bpe.coder(PATH, P.PATTERN)
    whole = odd_text(r, 60_000)
    rows = [(1, whole), (1, whole), (None, whole[:70_000]), (3, "x" * 200_000), (4, None), (5, "short")]
    got = sorted(((x.doc_id, x.ids) for x in bpe.encode(clashing(spark, rows), PATH, P.PATTERN).collect()), key=repr)
    assert got == sorted(((i, enc.encode_ordinary(t or "")) for i, t in rows), key=repr)


def test_a_text_of_many_megabytes(spark):
    text = "The quick brown fox, 漢字 and 1234 more.\n" * 200_000
    got = bpe.digests(bpe.encode(spark.createDataFrame([(1, text)], "doc_id long, text string"), PATH, P.PATTERN), PATH, P.PATTERN).first()
    names = [str(i) for i in range(bpe.coder(PATH, P.PATTERN).max_token_value + 1)]
    import numpy as np

    enc = bpe.coder(PATH, P.PATTERN)
    assert (got.n_tokens, got.ids_sha256, got.decoded_sha256) == bpe.digest(np.array(enc.encode_ordinary(text)), enc, names)


def test_malformed_files_never_raise():
    r, raw = random.Random(3), bytes(random.Random(4).randrange(256) for _ in range(576 * 40))
    data = matroska.mux(raw)
    for n in range(1500):
        own = bytearray(data[: r.randrange(200, 6000)] if n % 2 else data[:3000])
        for _ in range(r.randint(1, 12)):
            own[r.randrange(len(own))] = r.randrange(256)
        for p in matroska.parse(bytes(own))["packets"]:
            assert 0 <= p[0] < 1 << 31 and -(1 << 63) <= p[1] < 1 << 63 and 0 <= p[2] <= p[3] <= len(own)
    block = matroska.element(matroska.SIMPLE, b"\x81\0\0\0abc")
    assert not matroska.parse(matroska.element(matroska.SEGMENT, block))["packets"]
    late = matroska.element(matroska.SEGMENT, matroska.element(matroska.CLUSTER, matroska.element(matroska.TIME, b"\xff" * 12), block))
    assert len(matroska.parse(late)["packets"]) == 1
    open_ends = b"".join(matroska._id(matroska.CLUSTER) + b"\xff" + matroska.element(matroska.TIME, 5) + block for _ in range(3000))
    assert len(matroska.parse(matroska._id(matroska.SEGMENT) + b"\xff" + open_ends)["packets"]) == 3000


@pytest.mark.parametrize("size", [0, 1, 575, 576, 577, 576 * 300])
def test_feature_says_what_the_payload_says(size):
    raw = random.Random(size).randbytes(size)
    payload = matroska.padded(raw)
    found = matroska.parse(matroska.mux(payload))
    frames = len(payload) // 576
    assert (found["clusters"], found["blocks"], len(found["packets"]), len(found["cues"])) == (-(-frames // 256), -(-frames // 8), frames, -(-frames // 256))
    assert b"".join(matroska.mux(payload)[p[2] : p[3]] for p in found["packets"]) == payload


def test_mentions_of_one_person_agree():
    new, n = pii.rewrite("Mr. John Smith met Dr. Smith, Mrs. SMITH and Maria Smith; call +1 (212) 555-0100 or 212-555-0100.")
    words = new.replace(",", "").replace(";", "").split()
    family = words[2]
    assert n == 6 and family != "Smith" and words[5] == family and words[7] == family.upper() and words[10] == family
    digits = ["".join(c for c in x if c.isdigit())[-10:] for x in new.split(" call ")[1].split(" or ")]
    assert digits[0] == digits[1] != "2125550100"
    russian = pii.rewrite("Frau Иванова und Herr Иванов")[0].split()
    assert russian[1] == russian[4] + "а"


@pytest.mark.parametrize("most", [0, 50_000])
def test_many_surnames_stay_apart_on_both_paths(spark, monkeypatch, most):
    monkeypatch.setattr(pii, "MOST_BROADCAST", most)
    syllables = ["ba", "ce", "di", "fo", "gu", "ka", "le", "mi", "no", "pu"]
    names = [(a + b + c + d).capitalize() for a in syllables for b in syllables for c in syllables for d in syllables]
    rows = [(i if i % 3 else None, f"Mr. {n} came") for i, n in enumerate(names)] + [(7, "Mrs. Maria met Mr. James"), (7, None), (7, "")]
    out = pii.pseudonymise(clashing(spark, rows))
    assert out.columns == [*CLASH.replace(",", "").split()[::2], "n_entities"]
    texts = [r.text for r in out.collect()]
    made = [t[4:-5] for t in texts if t and t.endswith(" came")]
    assert len(texts) == len(rows) and len(set(made)) == len(names) and not set(made) & set(names) and all(m.isalpha() and m.istitle() for m in made)


def test_helper_columns_never_clash(spark):
    item = " ".join(f"w{i}" for i in range(30))
    rows = [(1, f"so {item} it goes"), (1, "clean words only"), (None, f"again {item}"), (None, None), (2, "")]
    docs = clashing(spark, rows)
    bench = spark.createDataFrame([(9, item)], "item_id long, text string")
    left = decontam.decontaminate(docs, bench)
    assert left.columns == docs.columns and sorted((r.doc_id, r.text) for r in left.collect() if r.doc_id) == [(1, "clean words only"), (2, "")] and left.count() == 3
    scored = quality.score(docs, quality.fit(docs))
    assert scored.count() == 5 and "_text" in scored.columns and dict(scored.dtypes)["keep"] == "boolean"
    assert decontam.decontaminate(docs.limit(0), bench).count() == 0


def test_repeated_ids_link_nothing_by_themselves(spark):
    a, b = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(40))
    rows = [(3, a), (3, b), (5, a), (1, b), (6, b + " more"), (7, None), (None, a)]
    got = sorted(((x.doc_id, x.component_id) for x in ngram_join.similar(clashing(spark, rows), 4, 85).collect()), key=repr)
    assert got == sorted([(3, 3), (3, 1), (5, 3), (1, 1), (6, 1), (7, 7), (None, None)], key=repr)


def test_toxicity_of_empty_tables_and_repeated_rows(spark):
    docs = clashing(spark, [(1, "you idiot"), (1, "you idiot"), (2, None), (None, "x")])
    labels = spark.createDataFrame([(1, 1), (2, 0), (2, 0)], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels)
    assert toxicity.score(docs, model).count() == 4 and toxicity.score(docs.limit(0), model).count() == 0
    assert toxicity.score(docs, toxicity.fit(docs.limit(0), labels)).count() == 4
