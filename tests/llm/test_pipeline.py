"""The pipeline on cases planted in a small corpus."""

import numpy as np

import corpus_pipeline
from nnhash.llm.queries import tokenizer_path

from .test_llm import changed, labelled, prose, rng


def test_pipeline_on_planted_cases(spark, tmp_path):
    r = rng(21)
    docs, labels, truth = labelled(spark, 400)
    rows = [(x["doc_id"], x["text"], x["lang"], "s", 0) for x in docs.collect()]
    passage, item = prose(r, 80), prose(r, 40)
    base = prose(r, 200)
    planted = {1000: base, 1001: base, 1002: changed(r, base, 1), 1003: prose(r, 60) + passage + prose(r, 60), 1004: prose(r, 70) + passage, 1005: prose(r, 50) + " " + item, 1006: prose(r, 90)}
    rows += [(k, t, "en", "s", len(t)) for k, t in planted.items()] + [(None, prose(r, 30), None, None, None)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, item), (2, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    now = spark.read.parquet(str(tmp_path / "documents.parquet"))
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        now = stage(spark, now, str(tmp_path))
        now.write.parquet(str(tmp_path / name))
        now = spark.read.parquet(str(tmp_path / name))
        seen[name] = {x["doc_id"]: x for x in now.collect()}
        if name != "packing":
            assert now.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    bad = [i for i, y in truth.items() if y]
    good = [i for i, y in truth.items() if not y]
    assert sum(i in seen["toxicity"] for i in bad) <= 0.1 * len(bad) and sum(i in seen["toxicity"] for i in good) >= 0.95 * len(good)
    assert 1000 in seen["near_copies"] and not {1001, 1002} & set(seen["near_copies"])
    assert {*good, *planted} - {1001, 1002} - set(seen["near_copies"]) <= set(truth)  # what is missing was judged toxic
    for k in (1003, 1004):
        assert passage not in seen["repeats"][k]["text"] and seen["repeats"][k]["n_chars"] == len(seen["repeats"][k]["text"])
    assert seen["repeats"][1006]["text"] == planted[1006]
    assert 1005 not in seen["decontamination"] and set(seen["repeats"]) - set(seen["decontamination"]) == {1005}
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer_path())
    ids = {}
    for x in sorted(now.collect(), key=lambda x: (x["doc_id"] or -1, x["start"])):
        ids.setdefault(x["doc_id"], []).extend(np.frombuffer(x["ids"], "<u4").tolist())
    assert ids == {k: [*tok.encode(x["text"], add_special_tokens=False).ids, 2] for k, x in seen["decontamination"].items()}


def test_pipeline_on_empty_and_null_tables(spark, tmp_path):
    """Without labels nothing is toxic; without benchmark nothing is contaminated; null and empty texts stay."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, score string, digest string"
    rows = [(1, None, None, None, None, "a", "b"), (1, None, None, None, None, "a", "b"), (None, None, None, None, None, None, None), (2, "", "en", "s", 0, "a", "b"), (3, "same words here in a row", "en", "s", 9, None, None), (3, "same words here in a row", "en", "s", 9, None, None), (4, "x" * 300_000, "en", "s", 300_000, None, None)]
    for name, docs in (("none", []), ("odd", rows)):
        d = tmp_path / name
        spark.createDataFrame(docs, schema).write.parquet(str(d / "documents.parquet"))
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(d / "labels.parquet"))
        spark.createDataFrame([], "item_id long, text string").write.parquet(str(d / "benchmark.parquet"))
        out = corpus_pipeline.run(spark, str(d)).collect()
        if not docs:
            assert out == []
        else:
            # one of each repeated row stays; document 4 repeats itself and is gone
            assert sorted(((x["doc_id"] or -1), x["doc_tokens"]) for x in out) == [(-1, 1), (1, 1), (2, 1), (3, 7)]


def test_repeats_of_51_short_words_are_cut(spark):
    """Passages far below 400 bytes, with other space between the words, in one document and at both ends; 50 words stay."""
    r = rng(31)
    short = lambda n: " ".join("".join(chr(97 + x) for x in r.integers(26, size=3)) for _ in range(n))
    p, q, s, fifty = short(51), short(51), short(60), short(50)
    own = [short(30) for _ in range(12)]
    texts = {1: f"{own[0]} {p} {own[1]}", 2: own[2] + "\n" + p.replace(" ", "\n "), 3: f"{q} é{own[3]} {q} {own[4]}", 4: f"{own[5]} {fifty} {own[6]}", 5: f"{own[7]} {fifty} {own[8]}", 6: f" {s} ", 7: f"ü{own[9]} {s}", 8: None, 9: own[10]}
    df = spark.createDataFrame([(k, t, len(t or "")) for k, t in texts.items()], "doc_id long, text string, n_chars long")
    got = {x["doc_id"]: x for x in corpus_pipeline.repeats_out(spark, df, "").collect()}
    words = {k: (x["text"] or "").split() for k, x in got.items()}
    want = {1: f"{own[0]} {own[1]}", 2: own[2], 3: f"é{own[3]} {own[4]}", 4: texts[4], 5: texts[5], 7: f"ü{own[9]}", 8: "", 9: own[10]}
    assert words == {k: t.split() for k, t in want.items()}
    assert all(x["n_chars"] == len(x["text"] or "") for x in got.values()) and got[4]["text"] == texts[4] and got[8]["text"] is None


def test_word_repeats_equal_brute_force(spark):
    r = rng(32)
    vocabulary = ["a", "be", "é", "dog"]
    texts = [" ".join(vocabulary[i] for i in r.integers(4, size=120)) for _ in range(6)]
    texts += [" ".join(texts[0].split()[9:80] + texts[3].split()[30:83]), " ".join(texts[1].split()[:51]), "a " * 70, "be a " * 26]
    count = {}
    for t in texts:
        w = t.split()
        for i in range(len(w) - 50):
            count[tuple(w[i : i + 51])] = count.get(tuple(w[i : i + 51]), 0) + 1
    want = {}
    for k, t in enumerate(texts):
        w = t.split()
        gone = {j for i in range(len(w) - 50) if count[tuple(w[i : i + 51])] > 1 for j in range(i, i + 51)}
        if gone:
            want[k] = [x for j, x in enumerate(w) if j not in gone]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for most in (2000, 1):
        got = {x["doc_id"]: x["kept_text"].split() for x in corpus_pipeline.repeats.cut_passages(df, words=51, length=10_000, most=most).where("n_removed > 0").collect()}
        assert got == want
