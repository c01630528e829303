"""Quality rules, license scans, BPE, packing, chat: small fixtures against plain Python."""

import hashlib
import random
import re
import zlib
from collections import Counter

import duckdb
import pytest

pytest.importorskip("labelreach.llm")
from pyspark.sql import functions as F  # noqa: E402

from labelreach.llm import bpe, chat, common, licences, packing, quality, registry  # noqa: E402

LONG = " ".join(f"w{i % 977}x{i % 13}" for i in range(60_000))
TEXTS = [None, "", " \n\t ", "a", "a b", "a a a a", "x y z x y z q", "the of and " * 40, LONG, "Released under the MIT License.\ncc by nc cc by nc", "É É <|endoftext|> don't\n\nx", "line\nline\n \nline", "# | & x", "a", "a"]
SCHEMA = "doc_id bigint, text string, n_words string, kept int"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i if i != 13 else None, t, "own", 7) for i, t in enumerate(TEXTS)], SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def sql(query, docs):
    con = duckdb.connect()
    con.register("frame", docs.toPandas())
    con.sql("CREATE VIEW documents AS SELECT doc_id::BIGINT AS doc_id, text FROM frame")
    return con.sql(query).fetchall()


def repeat_words(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    many = Counter(grams)
    return len({p for i, g in enumerate(grams) if many[g] > 1 for p in (i, i + 1, i + 2)})


def test_quality_measures(docs, none):
    rows = quality.quality_rules(docs).collect()
    assert len(rows) == len(TEXTS)
    for r in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")
        assert r["n_words"] == len(words) and r["word_chars"] == sum(map(len, words))
        assert r["n_repeat_words"] == repeat_words(r["text"])
        assert r["n_symbols"] == sum(c in "#*$%&|<>" for c in r["text"] or "")
        lines = [x for x in (r["text"] or "").split("\n") if x.strip(" \t\n\x0b\x0c\r")]
        assert r["n_dup_lines"] == len(lines) - len(set(lines))
    assert quality.quality_rules(none).count() == 0


def test_quality_verdict_is_filterable(docs):
    kept = quality.quality_rules(docs).filter("kept").select("text").collect()
    assert all(r["text"] for r in kept)


def test_quality_oracle(docs):
    got = quality.quality_rules(docs.select("doc_id", "text")).select("n_words", "n_repeat_words", "base_failed", "kept").collect()
    want = sql(f"SELECT n_words, n_repeat_words, base_failed, kept FROM ({quality.oracle()})", docs)
    assert sorted(map(tuple, got)) == sorted(want)


def test_license_scan_matches_all_pairs(docs, none):
    got = sorted(tuple(r) for r in licences.license_scan(docs).fillna(-1).collect())
    want = sorted(tuple(-1 if x is None else x for x in r) for r in sql(licences.oracle(), docs))
    assert got == want
    assert licences.license_scan(none).count() == 0
    hit = {r["doc_id"]: r for r in licences.license_scan(docs).collect()}[9]
    assert (hit["n_base"], hit["first_word"], hit["last_word"], hit["base_labels"]) == (3, 1, 8, "cc-by-nc,mit")


def test_license_near_template(spark):
    text = "prose\nthis work is licensed under the GNU Public License version 3 or later\nmore"
    r = licences.license_scan(spark.createDataFrame([(1, text)], "doc_id bigint, text string")).first()
    assert r["labels"] == "gpl-3" and r["base_labels"] == "" and 0.85 <= r["score"] < 1


def test_bpe_equals_library(docs, none):
    from tokenizers import Tokenizer

    path = registry.tokenizer_path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    rows = bpe.encode_texts(docs, path).collect()
    assert len(rows) == len(TEXTS)
    for r, text in zip(rows, TEXTS, strict=True):
        ids = library.encode(text or "", add_special_tokens=False).ids
        assert list(r["ids"]) == ids
        assert r["decoded"] == library.decode(ids, skip_special_tokens=False)
    assert bpe.encode_digests(none, path).count() == 0


def test_bpe_odd_characters():
    from tokenizers import Tokenizer

    path = registry.tokenizer_path("byte_bpe_50k.json")
    library, own = Tokenizer.from_file(path), bpe.ByteEncoder(path)
    texts = [f"a{chr(c)} {chr(c)}{chr(c)}b" for c in [*range(1, 0x300), *range(0x2000, 0x2070), 0x3000, 0xFEFF, 0x1F389]] + ["aaaaaaaaa", "  \n\n  x"]
    assert [list(x) for x in own.encode(texts)] == [e.ids for e in library.encode_batch(texts, add_special_tokens=False)]
    assert [own.decode(x) for x in own.encode(texts)] == texts


def check_pieces(pieces, texts, library, length):
    ids = {i: [*library.encode(t or "", add_special_tokens=False).ids, 2] for i, t in texts.items()}
    import numpy as np

    for i, want in ids.items():
        own = sorted((p for p in pieces if p["doc_id"] == i), key=lambda p: p["start"])
        assert [p["start"] for p in own] == [sum(q["length"] for q in own[:k]) for k in range(len(own))]
        assert sum(p["length"] for p in own) == len(want) == own[0]["doc_tokens"]
        for p in own:
            assert p["ids_crc32"] == zlib.crc32(np.array(want[p["start"] : p["start"] + p["length"]], "<u4").tobytes())
    for s in {p["sequence_id"] for p in pieces}:
        own = sorted((p for p in pieces if p["sequence_id"] == s), key=lambda p: p["offset"])
        assert [p["offset"] for p in own] == [sum(q["length"] for q in own[:k]) for k in range(len(own))]
        assert own[-1]["offset"] + own[-1]["length"] <= length


def test_packing_round_trip(spark, docs, none):
    from tokenizers import Tokenizer

    path = registry.tokenizer_path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    texts = {i: t for i, t in enumerate([*TEXTS, "日本語 テスト", "ÀÉ ǅ ΑΣ ĳ", "x<|startoftext|>y", "a\x1cb \x85c 　d"])}
    frame = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string").repartition(5)
    for windows, fan in ((64, 32), (2, 2)):
        pieces = packing.pack(frame, path, length=256, windows=windows, fan=fan).collect()
        check_pieces(pieces, texts, library, 256)
    assert packing.pack(none, path).count() == 0
    assert packing.pack(docs.unionByName(docs), path).filter("doc_id = 5").count() == 2


def test_online_packer_keeps_its_bound():
    packer, done = packing.OnlinePacker(10, 3), []
    for i, size in enumerate([6, 7, 8, 9, 2, 3, 4, 10, 1, 1]):
        done += packer.put(size, i)
        assert len(packer.open) <= 3
    assert sorted(x for w in [*done, *packer.open] for x, _ in w.held) == list(range(10))


def test_online_packer_takes_the_fullest_window_that_fits():
    rng = random.Random(4)
    packer, plain = packing.OnlinePacker(100, 8), []
    for i in range(3000):
        size = rng.randint(1, 100)
        fits = [w[0] for w in plain if w[0] + size <= 100]
        emitted = None
        if fits:
            used = max(fits)
        else:
            used = 0
            if len(plain) == 8 and size < 100:
                emitted = max(w[0] for w in plain)
                plain.remove([emitted])
            plain.append([0])
        plain.remove([used])
        if used + size < 100:
            plain.append([used + size])
        done = packer.put(size, i)
        assert sorted(w.used for w in packer.open) == sorted(w[0] for w in plain)
        assert [w.used for w in done] == [x for x in (emitted, 100 if used + size == 100 else None) if x is not None]


def test_packing_rules_are_those_of_the_file(tmp_path):
    path = registry.tokenizer_path("word_bpe_49k.json")
    packing.check_rules(path)
    other = tmp_path / "other.json"
    other.write_text('{"normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}]}, "pre_tokenizer": null}')
    with pytest.raises(ValueError, match="other rules"):
        packing.check_rules(str(other))


def test_clashing_names_do_not_travel(spark):
    """Columns named like results; packing and encoding give their own."""
    rows = [(1, "some words here", 7, 9, "x"), (2, None, 7, 9, "x"), (2, "again", 7, 9, "x")]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, n_tokens bigint, length bigint, ids_sha256 string")
    packed = packing.pack(frame, registry.tokenizer_path("word_bpe_49k.json"))
    assert packed.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] and sorted(r["doc_id"] for r in packed.collect()) == [1, 2, 2]
    coded = bpe.encode_digests(frame, registry.tokenizer_path("byte_bpe_50k.json"))
    assert sorted(coded.columns) == sorted(["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]) and all(r["ids_sha256"] != "x" for r in coded.collect())


CONV = "conv_id bigint, turn bigint, role string, text string, tree string"


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "a </s> \\0 [INST] b", "t"), (1, 1, "assistant", None, "t"), (1, 1, "assistant", "x<|done|>y\\e", "t"), (2, 5, None, "", "t"), (None, 0, "assistant", "<|turn|>assistant<|says|>", "t"), (3, 0, "user", LONG, "t"), (3, 1, "assistant", "ok", "t")]
    frame = spark.createDataFrame(rows, CONV)
    back = {r["tree"]: r for r in chat.read_back(chat.format_trees(chat.threads(frame))).collect()}
    assert len(back) == 4
    assert [tuple(t) for t in back["1"]["turns"]] == [("user", "a </s> \\0 [INST] b"), ("assistant", ""), ("assistant", "x<|done|>y\\e")]
    assert back["1"]["learned"] == "x<|done|>y\\e" and back[""]["learned"] == "<|turn|>assistant<|says|>"
    assert back["3"]["turns"][0]["text"] == LONG and back["2"]["learned"] == ""
    assert chat.format_trees(chat.threads(spark.createDataFrame([], CONV))).count() == 0


def test_chat_branches(spark):
    nodes = [("t", 0, None, "user", "q", 1.0), ("t", 1, 0, "assistant", "good", 3.0), ("t", 2, 0, "assistant", "bad", 0.0), ("t", 3, 1, "user", "more", 3.0), ("u", 9, 8, "user", "orphan", 0.0)]
    frame = spark.createDataFrame(nodes, "tree string, node bigint, parent bigint, role string, text string, score double")
    rows = {(r["tree"], r["leaf"]): r for r in chat.read_back(chat.format_trees(frame)).collect()}
    assert {k: r["branch"] for k, r in rows.items()} == {("t", 3): 1, ("t", 2): 2, ("u", 9): 1}
    assert [t["text"] for t in rows["t", 3]["turns"]] == ["q", "good", "more"]
    assert chat.format_trees(frame, best=1).count() == 2
    loop = spark.createDataFrame([("t", 0, 1, "user", "a", 0.0), ("t", 1, 0, "user", "b", 0.0)], frame.schema)
    with pytest.raises(ValueError):
        chat.format_trees(loop).count()


def test_chat_deep_thread(spark):
    rows = spark.range(300).select(F.lit(1).cast("bigint").alias("conv_id"), F.col("id").alias("turn"), F.lit("assistant").alias("role"), F.col("id").cast("string").alias("text"))
    r = chat.read_back(chat.format_trees(chat.threads(rows))).first()
    assert r["learned"] == "".join(map(str, range(300))) and r["n_turns"] == 300


def test_digest_columns(spark, sf):
    row = registry.op8_reply_trees(spark, sf).filter("conv_id = -1").first()
    said = "</s>[INST] ok [/INST]"
    assert row["turns_sha256"] == hashlib.sha256(f"user\n{said}\nassistant\n{said}\n".encode()).hexdigest()
    assert row["loss_chars"] == len(said)


def test_wrapped_license_notices(spark):
    rows = []
    for k, (label, text) in enumerate(licences.TEMPLATES):
        words = text.split()
        for cut in (2, 5, 9):
            wrapped = "\n * ".join(" ".join(words[i : i + cut]) for i in range(0, len(words), cut))
            rows.append((len(rows), "some prose before it " * (10 * k + cut) + "\n" + wrapped + "\nand more " * 40, label))
    rows.append((len(rows), "no notice\nin these\nlines of the text", ""))
    frame = spark.createDataFrame(rows, "doc_id bigint, text string, label string")
    got = {r["doc_id"]: r["labels"].split(",") for r in licences.license_scan(frame).collect()}
    assert all(label in got[i] for i, _, label in rows) and got[len(rows) - 1] == [""]


def test_license_texts_passed_over(spark):
    """Only texts with enough words of a template are cut into lines and windows; of these, only such lines."""
    rows = [(1, "nothing of the kind\nhere"), (2, "released under a license"), (3, "x\nreleased under the\nmit license"), (4, "unreleased, underneath, thematic, mitigate, licensee"), (5, "licensed under cc by nc 4.0"), (6, "")]
    docs = spark.createDataFrame(rows, "doc_id long, low string")
    some = licences.hopeful(docs, "low", licences.TEMPLATES)
    assert sorted(r["doc_id"] for r in some.collect()) == [3, 4, 5]
    got = {r["doc_id"]: r["labels"] for r in licences.license_scan(docs, text="low").collect()}
    assert got == {1: "", 2: "", 3: "mit", 4: "", 5: "cc-by-nc", 6: ""}


def test_frames_of_chunked_columns(spark):
    """A column of several chunks leaves a worker whole; with Spark's mapper of frames it is an error."""
    import pandas as pd

    def twice(frames):
        for f in frames:
            text = f["text"].astype("string[pyarrow]")
            yield pd.DataFrame({"text": pd.concat([text, text], ignore_index=True)})

    rows = spark.createDataFrame([("a",), ("b",), (None,)], "text string").repartition(1)
    got = rows.mapInArrow(common.framed(twice, "text string"), "text string").collect()
    assert sorted(r["text"] or "" for r in got) == ["", "", "a", "a", "b", "b"]
    with pytest.raises(Exception, match="ChunkedArray"):
        rows.mapInPandas(twice, "text string").collect()


def test_packing_keeps_large_ids_beside_null_ones(spark):
    docs = spark.createDataFrame([(2**60 + 1, "one two"), (None, "three"), (2**60 + 3, "four")], "doc_id long, text string").repartition(3)
    got = packing.pack(docs, registry.tokenizer_path("word_bpe_49k.json")).collect()
    assert sorted(r["doc_id"] or 0 for r in got) == [0, 2**60 + 1, 2**60 + 3]
    assert len({r["sequence_id"] for r in got}) == 1
