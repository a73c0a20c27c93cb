"""The stages on planted cases."""

import corpus_pipeline
from bsprefine.llm.common import Scratch

FILLER = "the of and to in a is that"


def prose(seed, n=120):
    import random

    r = random.Random(seed)
    return " ".join(r.choice(FILLER.split()) if r.random() < 0.3 else f"{r.choice('bcdfg')}{r.choice('aeiou')}{r.choice('lmnrs')}{r.randrange(999)}" for _ in range(n))


def test_stages_on_planted_cases(spark):
    import re

    passage = prose(99, 70)
    texts = {1: prose(1), 2: prose(2) + " " + passage, 3: passage + " " + prose(3), 4: prose(1) + " extra", 5: "too short", 6: prose(6) + " write ann@mail.example.com now", 7: None}
    docs = spark.createDataFrame([(k, t, "en", "s", len(t or "")) for k, t in texts.items()], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    scratch, now, seen = Scratch(spark, "test"), docs, []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        now = scratch.keep(stage(spark, now, None), f"s{k}")
        seen.append({r.doc_id: r for r in now.collect()})
        if k < 4:
            assert now.columns == docs.columns
    rules, unique, cut, private, packed = seen
    assert set(rules) == {1, 2, 3, 4, 6} and set(unique) == {1, 2, 3, 6}
    words = lambda t: re.findall(r"\S+", t)
    assert words(cut[2].text) == words(texts[2])[:120] and words(cut[3].text) == words(texts[3])[70:] and cut[1].text == texts[1]
    assert cut[2].n_chars == len(cut[2].text) and "[EMAIL]" in private[6].text and "@" not in private[6].text
    assert set(packed) == {1, 2, 3, 6}


def test_run_is_the_stages_in_turn(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    rows = out.collect()
    assert rows and {"doc_id", "sequence_id", "offset"} <= set(out.columns)
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append(r)
    assert all(sum(r.length for r in x) <= 2048 for x in by.values())


def test_empty_documents(spark):
    docs = spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, None)
        assert out.count() == 0
