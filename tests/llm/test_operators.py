"""Each text operator against a brute-force version, on a fixture of edge cases and on the small documents table."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
from bsprefine import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from bsprefine.llm import addressable, brown, bytebpe, neardup, packing, pii, quality, substrings, syncmers
from bsprefine.llm.codes import WordCodes, byte_codes, safe_parts

WORD = _tokenizer_assets.path("word_bpe_49k.json")
RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
WORDS = re.compile(r"[^\x20\x09-\x0D]+")

LONG = " ".join(f"word{k % 700} of{k % 13}" for k in range(9000))
PASSAGE = " ".join(f"passage{k}" for k in range(60))
TEXTS = [
    None,
    "",
    " \t\n",
    "one",
    "Two words",
    "Café ÉTÉ naïve, don't stop... x_y! $$$ İstanbul ǅ ﬁn <|endoftext|> á  b\x1cc",
    "mail bob.x@mail.example.com, 10.0.0.255 and 10.0.0.256; card 4539 1488 0343 6467, +1 (555) 010-9999.",
    "line a b c\nline a b c\n\nline a b c\n" * 30,
    LONG,
    "start " + PASSAGE + " finish",
    "begin other " + PASSAGE + " end here too",
    "begin other " + PASSAGE + " end here too",
    " ".join(f"near{k}" for k in range(100)),
    " ".join(f"near{k}" for k in range(99)) + " changed",
    "日本語 テキスト 🙂🙂 emoji",
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(k, t, "en", f"w{k}") for k, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, words string").repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id bigint, text string")


@pytest.fixture(scope="module")
def repeated(spark):
    return spark.createDataFrame([(5, "same text here"), (5, "same text here"), (None, "lone"), (5, None), (None, None)], "doc_id bigint, text string")


def ids_of(text, end):
    tok = Tokenizer.from_file(WORD)
    return np.array(tok.encode(text or "", add_special_tokens=False).ids + [end], "<u4")


def test_word_codes_are_those_of_the_library():
    codes, tok = WordCodes(WORD), Tokenizer.from_file(WORD)
    texts = [t or "" for t in TEXTS] + ["A,b. C.D ,.x 12ab ab12, Straße,\nÜber. ÿ, 'tis it's we'll."]
    texts += ["İ, x İ. x. \u0958, y \ufb1d. z e\u0301, q. a\u0307, b ª, µ.", "a <|endoftext|> b<|startoftext|>c <|ENDOFTEXT|> <|EndOfText|>, <|endoftext|>. d", "<|endoftext|>\n<|endoftext|>, x, y"]
    import random

    r = random.Random(4)
    pool = ["İ", ",", ".", " ", " ", "\n", "a", "É", "\u0307", "\u0301", "e", "ß", "<|endoftext|>", "<|", "|>", "'s", "1", "日", "\u0958", "ª", "µ", "ÿ", "x"]
    texts += ["".join(r.choice(pool) for _ in range(r.randrange(1, 30))) for _ in range(4000)]
    for text, raw in zip(texts, codes.encode_many(texts)):
        assert np.frombuffer(raw, "<u4").tolist() == tok.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("limit", [2048, 64])
def test_packing(docs, limit):
    rows = packing.pack(docs, WORD, limit=limit, with_ids=True).collect()
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_seq.setdefault(r.sequence_id, []).append(r)
    for k, text in enumerate(TEXTS):
        ids, at = ids_of(text, 1), 0
        for r in sorted(by_doc[k], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    padding = 0
    for pieces in by_seq.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= limit
        padding += limit - at
    assert padding < limit + 16 * len(by_seq)


def test_spread_places_every_length():
    rng = np.random.default_rng(3)
    histogram = {int(k): int(n) for k, n in zip(rng.choice(np.arange(1, 100), 60, False), rng.integers(1, 50, 60))}
    placed = Counter()
    for pattern, count in packing.spread(histogram, 100):
        assert sum(pattern) <= 100 and list(pattern) == sorted(pattern, reverse=True)
        for length in pattern:
            placed[length] += count
    assert placed == histogram


def test_addressable_codes(docs):
    found = sorted(addressable.write_and_read(docs, WORD).collect(), key=lambda r: r.doc_id)
    at = 0
    for r, text in zip(found, TEXTS):
        ids = ids_of(text, 2)
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


def test_random_access_without_decoding():
    ids = np.random.default_rng(0).integers(0, 2**24, 3000)
    codes = addressable.Codes(*addressable.build(ids))
    assert [codes[k] for k in range(0, 3000, 37)] == ids[::37].tolist()
    assert (codes.slice(511, 2049) == ids[511:2049]).all() and len(codes.slice(5, 5)) == 0
    some = np.random.default_rng(1).permutation(3000)
    assert (codes.gather(some) == ids[some]).all() and len(codes.gather(some[:0])) == 0


@pytest.mark.parametrize("block_ids, step", [(40, 7), (1 << 19, 501)])
def test_ids_by_global_position(spark, docs, tmp_path, block_ids, step):
    """From the files, in many blocks or few; positions that aren't there, null or asked twice have a row each."""
    blocks = addressable.write(docs, f"file://{tmp_path}/codes", WORD, block_ids=block_ids)
    ids = np.concatenate([ids_of(text, 2) for text in TEXTS])
    asked = [*range(0, len(ids), step), len(ids) - 1, len(ids), -1, None, 0]
    got = addressable.lookup(blocks, spark.createDataFrame([(p,) for p in asked], "position long"), span=100).collect()
    assert len(got) == len(set(asked))
    assert all(r.id == (int(ids[r.position]) if r.position is not None and 0 <= r.position < len(ids) else None) for r in got)
    none = addressable.lookup(blocks.where("false"), spark.createDataFrame([(0,)], "position long")).collect()
    assert [(r.position, r.id) for r in none] == [(0, None)]


def test_byte_bpe_and_safe_parts(docs):
    codes = byte_codes(RANKS, _tokenizer_assets.PATTERN)
    for r in bytebpe.round_trip(docs, RANKS, _tokenizer_assets.PATTERN).collect():
        text = TEXTS[r.doc_id] or ""
        ids = codes.encode_ordinary(text)
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(text.encode()).hexdigest())
    mixed = "a  b\n\n c   \t d 'll we'll   \n x" * 400
    for about in (1, 7, 100):
        assert "".join(safe_parts(mixed, about)) == mixed
        assert bytebpe.encode(codes, mixed, about) == codes.encode_ordinary(mixed)


@pytest.mark.parametrize("rule", bytebpe.RULES)
def test_section_counts_add_up(docs, rule):
    codes = byte_codes(RANKS, _tokenizer_assets.PATTERN)
    rows = bytebpe.count_by_section(docs, RANKS, _tokenizer_assets.PATTERN, rule, separator="e").collect()
    for k, text in enumerate(TEXTS):
        own = sorted((r for r in rows if r.doc_id == k), key=lambda r: r.section)
        assert sum(r.n_tokens for r in own) == len(codes.encode_ordinary(text or ""))
        assert own[0].start_char == 0 and own[-1].end_char == len(text or "")
        assert all(a.end_char == b.start_char for a, b in zip(own, own[1:]))
    assert any(r.n_crossing for r in rows)


def test_allocation_rules():
    edges, starts, ends = np.array([0, 4, 10]), np.array([0, 3, 5]), np.array([3, 9, 10])
    assert bytebpe.share_out(edges, starts, ends, "start").tolist() == [0, 0, 1]
    assert bytebpe.share_out(edges, starts, ends, "end").tolist() == [0, 1, 1]
    assert bytebpe.share_out(edges, starts, ends, "most").tolist() == [0, 1, 1]


def luhn(digits):
    return sum(int(c) if k % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for k, c in enumerate(reversed(digits))) % 10 == 0


def plain_spans(text):
    shapes = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    for kind, shape in shapes.items():
        for m in re.finditer(shape, text):
            digits = re.sub("[^0-9]", "", m[0])
            if {"email": lambda: True, "ip": lambda: all(int(x) <= 255 for x in m[0].split(".")), "card": lambda: 13 <= len(digits) <= 19 and luhn(digits), "phone": lambda: 9 <= len(digits) <= 15}[kind]():
                yield kind, m.start(), m.end()


HARD = ["a@b.co_x@c.de.f", "1.2.3.4.5.6.7.8", "001.02.3.255 1.2.3.999", "4539148803436467 4539-1488-0343-6467  45391488034364671234", "+49 (30) 1234-567 8 +1", "🙂 x@y.zz +1 555 010 9999", "a@" * 50 + "b.c", "1-" * 40 + "1"]


def test_base_spans(spark):
    rows = [(k, t) for k, t in enumerate(HARD + [t or "" for t in TEXTS])]
    for r in pii.find(spark.createDataFrame(rows, "doc_id bigint, text string")).collect():
        assert [(s.kind, s.start, s.end) for s in r.base] == list(plain_spans(rows[r.doc_id][1]))
        assert {(s.kind, s.start, s.end) for s in r.base} <= {(s.kind, s.start, s.end) for s in r.spans}


def test_contexts_find_unseen_identifiers(spark):
    rows = [(k, f"words before; please write to user{k}@mail.example.com today, room {k} is free") for k in range(12)]
    rows += [(20, "please write to user7-at-mail9 today"), (21, "room 99 is free")]
    got = {r.doc_id: r for r in pii.find(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert [(s.kind, s.value) for s in got[20].spans] == [("email", "user7-at-mail9")] and not got[20].base
    assert not got[21].spans


def test_redaction_keeps_columns(docs, empty):
    out = pii.redact(docs)
    assert out.columns == docs.columns
    got = {r.doc_id: r for r in out.collect()}
    assert got[0].text is None and got[6].text.startswith("mail [EMAIL], [IP] and 10.0.0.256; card [CARD], [PHONE]") and got[6].words == "w6"
    assert pii.redact(empty).count() == 0


def jaccard_classes(texts, size, percent=80):
    sets = []
    for t in texts:
        w = WORDS.findall((t or "").encode().lower().decode())
        sets.append({tuple(w[k : k + size]) for k in range(len(w) - size + 1)} or ({tuple(w)} if w else set()))
    best = list(range(len(texts)))
    for _ in range(len(texts)):
        for i in range(len(texts)):
            for j in range(i):
                both = len(sets[i] & sets[j])
                if both and 100 * both >= percent * len(sets[i] | sets[j]):
                    best[i] = best[j] = min(best[i], best[j])
    return best, sets


@pytest.mark.parametrize("size", [2, 5])
def test_near_duplicates(docs, size):
    best, sets = jaccard_classes(TEXTS, size)
    for r in neardup.classes(docs, shingle=size).collect():
        assert (r.component_id, r.n_shingles, r.kept) == (best[r.doc_id], len(sets[r.doc_id]), best[r.doc_id] == r.doc_id)


def test_borderline_groups_of_near_copies(spark):
    rng = np.random.default_rng(1)
    base = [f"b{k}" for k in range(120)]
    texts = []
    for k in range(60):
        own = list(base)
        for at in rng.choice(120, rng.integers(0, 12), False):
            own[at] = f"x{k}_{at}"
        texts.append(" ".join(own))
    best, _ = jaccard_classes(texts, 2)
    got = {r.doc_id: r.component_id for r in neardup.classes(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()}
    assert [got[k] for k in range(60)] == best


def test_signatures_estimate_similarity():
    a, b = np.arange(1000, dtype=np.uint64), np.arange(250, 1250, dtype=np.uint64)
    share = (neardup.signature(neardup.mix64(a), 512) == neardup.signature(neardup.mix64(b), 512)).mean()
    assert abs(share - 0.6) < 0.1


def test_keep_one(docs, repeated):
    best, _ = jaccard_classes(TEXTS, 5)
    assert sorted(r.doc_id for r in neardup.keep_one(docs).collect()) == sorted(set(best)) and len(set(best)) == len(TEXTS) - 3
    assert neardup.keep_one(docs).columns == docs.columns
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in neardup.keep_one(repeated).collect()) == [(False, 5), (False, 5), (True, 0), (True, 0)]


def test_every_text_of_a_repeated_id_is_linked(spark):
    a, b = " ".join(f"a{k}" for k in range(40)), " ".join(f"b{k}" for k in range(40))
    rows = [(1, a), (1, b), (5, b + " more"), (7, a + " more"), (9, "something else here")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r.doc_id: r.component_id for r in neardup.classes(docs).collect()} == {1: 1, 5: 1, 7: 1, 9: 9}
    left = sorted((r.doc_id, r.text) for r in neardup.keep_one(docs).collect())
    assert len(left) == 3 and left[-1] == (9, "something else here") and len({t.split()[0] for _, t in left}) == 3


def test_hot_copies_are_joined_where_they_lie(spark, monkeypatch):
    from bsprefine.llm import common

    monkeypatch.setattr(common, "HOT_ROWS", 3)
    body = " ".join(f"w{k}" for k in range(90))
    docs = spark.createDataFrame([(k, body if k < 20 else f"{body} x{k}" if k < 40 else f"own{k} " * 50) for k in range(45)], "doc_id bigint, text string")
    assert {r.doc_id: r.component_id for r in neardup.classes(docs).collect()} == {k: 0 if k < 40 else k for k in range(45)}
    found = {r.doc_id: r.n_removed for r in substrings.deduplicate(docs).collect()}
    assert all(found[k] == 90 for k in range(40)) and all(found[k] == 50 for k in range(40, 45))


def test_repeats_inside_one_run_of_windows(spark):
    r = np.random.default_rng(7)
    texts = ["a " * 60, "x y z " * 15 + "end", " ".join(f"w{k}" for k in range(80)), "p q r " * 11 + "p q"]
    texts += [" ".join(r.choice(["a", "b", "c"], 12).tolist()) + " " + "k l m n " * int(r.integers(8, 14)) + " ".join(r.choice(["a", "b"], 9).tolist()) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    starts = Counter(tuple(w[i : i + 35]) for w in map(str.split, texts) for i in range(len(w) - 34))
    for row in substrings.deduplicate(docs).collect():
        w = texts[row.doc_id].split()
        gone = {j for i in range(len(w) - 34) if starts[tuple(w[i : i + 35])] > 1 for j in range(i, i + 35)}
        assert row.n_removed == len(gone)
    for h in (neardup.word_hashes(t, False) for t in texts):
        own = substrings.anchors(h, 35)[0]
        assert set(own.tolist()) == set(substrings.occurrences(h, 35).tolist())


def test_word_hashes_do_not_depend_on_parts(monkeypatch):
    text = "  one two\tthree\nONE é 日本 one " * 20
    whole = neardup.word_hashes(text, True)
    alone = [neardup.word_hashes(w, True)[0] for w in WORDS.findall(text)]
    monkeypatch.setattr(neardup, "_PART", 7)
    assert whole.tolist() == neardup.word_hashes(text, True).tolist() == alone and len(set(alone)) == 5


def test_bitmaps_let_all_their_keys_pass(spark):
    from bsprefine.llm.common import Bitmap

    keys = np.random.default_rng(0).integers(-(2**63), 2**63 - 1, 5000)
    bits = Bitmap(spark.createDataFrame([(int(k),) for k in keys], "h long"), "h")
    test = bits.tester()
    assert test(keys).all() and test(np.random.default_rng(1).integers(-(2**63), 2**63 - 1, 5000)).mean() < 0.1


def test_names_of_other_columns_are_free(spark):
    names = ["doc_id", "text", "row", "k1", "k2", "touched", "spans", "_words", "_q", "_x", "_nth", "id", "a.b", "own", "base"]
    body = " ".join(f"the word{k}" for k in range(40))
    rows = [tuple([k, t] + [f"{n}{k}" for n in names[2:]]) for k, t in enumerate([body + " mail ann@mail.example.com", body + " other end", None, "short"])]
    docs = spark.createDataFrame(rows, ", ".join(f"`{n}` " + ("bigint" if n == "doc_id" else "string") for n in names))
    for step, ids in ((quality.keep, [0, 1]), (neardup.keep_one, None), (lambda d: substrings.clean(d, window=20), [0, 1, 2, 3]), (pii.redact, [0, 1, 2, 3])):
        out = step(docs)
        assert out.columns == names
        found = {r[0]: r for r in out.collect()}
        assert ids is None or sorted(found) == ids
        for k, r in found.items():
            assert r[2:] == tuple(f"{n}{k}" for n in names[2:])
    assert "_q" in quality.judge(docs.drop("_q")).columns


def test_quality_measures(docs):
    for r in quality.judge(docs).collect():
        text = TEXTS[r.doc_id] or ""
        w = WORDS.findall(text)
        grams, covered, seen, dup = Counter(zip(w, w[1:], w[2:])), set(), set(), 0
        for k in range(len(w) - 2):
            if grams[tuple(w[k : k + 3])] > 1:
                covered |= {k, k + 1, k + 2}
        for line in text.split("\n"):
            if WORDS.search(line):
                dup += line in seen
                seen.add(line)
        q = r._q
        assert (q.n_words, q.word_chars, q.n_symbols, q.n_dup_lines, q.n_repeat_words) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered))
        assert q.base_failed == (len(w) < 50 or 100 * len(covered) > 50 * len(w)) and not (q.base_failed and q.kept)
        assert r.words == f"w{r.doc_id}"


def test_quality_plan_is_one_projection(docs):
    plan = quality.judge(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan.split("InMemoryRelation")[0] and "Python" not in plan


def test_syncmers(docs):
    rows = {r.doc_id: r for r in syncmers.fingerprints(docs).collect()}
    for k, text in enumerate(TEXTS):
        text, nxt = text or "", TEXTS[(k + 1) % len(TEXTS)] or ""
        edited = text[: len(text) - len(text) // 4] + nxt[: len(text) // 4]
        r = rows[k]
        assert (r.n_chars, r.edited_sha256) == (len(text), hashlib.sha256(edited.encode()).hexdigest())
        assert 0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1
    assert rows[10].fingerprint == rows[11].fingerprint and rows[10].near_next == 1
    assert rows[8].near_edited > 0.4 > rows[8].near_next


def test_syncmers_don_t_depend_on_context(spark):
    middle = " ".join(f"m{k * 7 % 101}" for k in range(300))
    found = syncmers.anchors(spark.createDataFrame([("a b c " + middle,), (middle + " x y z w",)], "text string"), "text", "a").collect()
    a, b = ({x.hash for x in r.a} for r in found)
    assert len(a & b) / len(a | b) > 0.9


def test_syncmers_match_all_anchors_in_order(spark):
    """Every anchor with its position, and swapped halves are not the same text."""
    words = [f"o{k * k % 997}x{k}" for k in range(2000)]
    one, swapped, inserted = " ".join(words), " ".join(words[1000:] + words[:1000]), " ".join(words[:700] + [f"new{k}" for k in range(50)] + words[700:])
    rows = syncmers.fingerprints(spark.createDataFrame([(0, one), (1, swapped), (2, one), (3, inserted)], "doc_id bigint, text string")).orderBy("doc_id").collect()
    assert 0.3 < rows[0].near_next < 0.4 and 0.9 < rows[2].near_next < 0.999
    listed = rows[0].fingerprint.split("|")[0].split()
    at = [int(x.split(":")[0]) for x in listed]
    assert len(at) > 500 and at == sorted(set(at))


def test_syncmers_compare_texts_on_both_sides_of_the_unit_switch(spark):
    base = " ".join(f"w{k * 37 % 89}" for k in range(60))
    rows = syncmers.fingerprints(spark.createDataFrame([(0, base[:149]), (1, base[:151]), (2, "")], "doc_id bigint, text string")).orderBy("doc_id").collect()
    assert rows[0].near_next > 0.8 and rows[1].near_edited > 0.5 and rows[1].near_next == 0
    assert set(rows[0].fingerprint.split("|")[1].split()) & set(rows[1].fingerprint.split("|")[1].split())


@pytest.mark.parametrize("hot", [5000, 1])
def test_substrings(docs, hot):
    split = [WORDS.findall(t or "") for t in TEXTS]
    windows = Counter(tuple(w[k : k + 35]) for w in split for k in range(len(w) - 34))
    for r in substrings.deduplicate(docs, hot=hot, with_text=True).collect():
        w, mask = split[r.doc_id], set()
        for k in range(len(w) - 34):
            if windows[tuple(w[k : k + 35])] > 1:
                mask |= set(range(k, k + 35))
        kept = [x for k, x in enumerate(w) if k not in mask]
        assert (r.n_words, r.n_removed, r.kept_sha256) == (len(w), len(mask), hashlib.sha256(" ".join(kept).encode()).hexdigest())
        assert WORDS.findall(r.kept_text) == kept


def test_suffix_automaton_finds_repeats():
    machine = substrings.SuffixAutomaton()
    for s in ("abcabx", "zzabc", "q"):
        machine.add(s)
    machine.finish()
    assert list(machine.repeats("abcabx", 2)) == [(0, 5)] and list(machine.repeats("zzabc", 3)) == [(2, 5)]


def test_clean_keeps_rows_and_columns(docs, repeated):
    out = substrings.clean(docs)
    assert out.columns == docs.columns and out.count() == len(TEXTS)
    assert {r.doc_id: r.text for r in out.collect()}[9] == "start finish"
    assert substrings.clean(repeated).count() == 5


def test_scores(docs):
    import math

    held = lambda k: zlib.crc32(str(k).encode()) % 7 == 2
    split = [(t or "").encode().lower().split() + [b""] for t in TEXTS]
    counts = Counter(x for k, w in enumerate(split) if not held(k) for x in w)
    n, v = sum(counts.values()), len(counts)
    for options in ({}, {"frequent": 40}, {"frequent": 1}):
        for r in brown.score(docs, **options).collect():
            w = split[r.doc_id]
            base = sum(math.log10((counts[x] + 1) / (n + v + 1)) for x in w)
            assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held(r.doc_id), len(w), sum(counts[x] > 0 for x in w), n)
            assert abs(r.base_score - base) < 1e-6 * max(1, -base) and r.score < 0


def brute_scores(texts, held, made, n_classes):
    """Scores by the definition, in plain Python, given the classes of indexed words."""
    import math

    model = made.model
    split = [(t or "").encode().lower().split() + [b""] for t in texts]
    counts = Counter(x for k, w in enumerate(split) if not held(k) for x in w)
    n, v = sum(counts.values()), len(counts)
    of = {w: int(model.of[k]) for w, k in model.index.items()}
    seen = lambda w: of.get(w, brown.OTHER)
    # pairs of classes while words without an index have none, then their best classes
    pairs, near = np.zeros((n_classes, n_classes)), {}
    for k, words in enumerate(split):
        for i, w in enumerate(words):
            if held(k):
                continue
            before = seen(words[i - 1]) if i else brown.END
            if w in of or i and words[i - 1] in of or not i:
                pairs[before, seen(w)] += (w in of) or (i > 0 and words[i - 1] in of)
            if w not in of:
                near.setdefault(w, Counter()).update([(0, before), (1, seen(words[i + 1]) if i + 1 < len(words) else brown.OTHER)])
    given = np.log((pairs + 0.1) / (pairs.sum(1, keepdims=True) + 0.1 * n_classes))
    price = np.log(pairs.sum(0) + 1)
    for w, contexts in near.items():
        gain = sum(c * (given[x] if side == 0 else given[:, x]) for (side, x), c in contexts.items()) - counts[w] * price
        gain[[brown.END, brown.OTHER]] = -np.inf
        of[w] = int(gain.argmax())
    assert set(of) == set(counts)
    final, mass = np.zeros((n_classes, n_classes)), Counter()
    for k, words in enumerate(split):
        if not held(k):
            for before, w in zip([None, *words], words):
                final[brown.END if before is None else of[before], of[w]] += 1
                mass[of[w]] += 1
    transitions = (final + 0.1) / (final.sum(1, keepdims=True) + 0.1 * n_classes)
    out = []
    for words in split:
        total = 0.0
        for before, w in zip([None, *words], words):
            a, b = brown.END if before is None else of.get(before, brown.OTHER), of.get(w, brown.OTHER)
            emission = counts[w] / mass[b] if w in of else 1.0
            total += math.log10(model.weight * transitions[a, b] * emission + (1 - model.weight) * (counts[w] + 1) / (n + v + 1))
        out.append(total)
    return out, transitions


@pytest.mark.parametrize("options", [{"n_classes": 6}, {"frequent": 40, "n_classes": 6}, {"frequent": 12, "n_classes": 5}, {"frequent": 40, "n_classes": 6, "tolerance": 1e9}])
def test_scores_are_those_of_the_definition(spark, docs, options):
    held = lambda k: zlib.crc32(str(k).encode()) % 7 == 2
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    made = brown.train(texts, brown.word_counts(texts).cache(), **options)
    want, transitions = brute_scores(TEXTS, held, made, options["n_classes"])
    assert np.allclose(transitions, made.model.transitions)
    for r in brown.score(docs, **options).collect():
        assert abs(r.score - want[r.doc_id]) < 1e-6 * abs(want[r.doc_id])


def test_a_block_of_bigrams_from_many_tasks_is_the_same(spark, docs, monkeypatch):
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    counts = brown.word_counts(texts).cache()
    whole = brown.train(texts, counts, frequent=100)
    for name, value in (("PARTS", 1), ("MERGED", 50), ("CHUNK", 500), ("CELLS", 200)):
        monkeypatch.setattr(brown, name, value)
    assert np.allclose(brown.train(texts, counts, frequent=100).model.transitions, whole.model.transitions)


def test_packed_numbers():
    for kind, top in (("u4", 2**32 - 1), ("u8", 2**40)):
        x = np.array([0, 1, 255, 256, top])
        assert brown.unpack(brown.pack(x, kind), kind).tolist() == x.tolist() and not len(brown.unpack(brown.pack(x[:0], kind), kind))


def test_model_beats_word_frequencies_on_held_out_texts(spark):
    for options in ({}, {"frequent": 300}):
        rows = brown.score(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"), **options).where("held_out").collect()
        assert sum(r.score for r in rows) > sum(r.base_score for r in rows)


def test_classes_grow_with_the_vocabulary(spark):
    many = spark.createDataFrame([(None, " ".join(f"w{k}" for k in range(64_000)))], "doc_id bigint, text string")
    assert brown.train(many, brown.word_counts(many).cache(), tolerance=10.0).model.n_classes == 40


def test_exchange_goes_on_until_both_halves_gain_little(docs):
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    model = brown.train(texts, brown.word_counts(texts).cache(), n_classes=6).model
    assert model.turns >= 3 and len(model.likelihoods) == model.turns + 1
    assert model.likelihoods[-1] - model.likelihoods[-3] < 0.01 * model.n
    assert all(b - a >= 0.01 * model.n for a, b in zip(model.likelihoods[1:-3], model.likelihoods[3:-1]))


RUNS = {
    "op1": lambda d: packing.pack(d, WORD),
    "op2": lambda d: addressable.write_and_read(d, WORD),
    "op3": lambda d: bytebpe.round_trip(d, RANKS, _tokenizer_assets.PATTERN),
    "op4": lambda d: bytebpe.count_by_section(d, RANKS, _tokenizer_assets.PATTERN),
    "op5": pii.find,
    "op6": neardup.classes,
    "op7": quality.judge,
    "op8": syncmers.fingerprints,
    "op9": substrings.deduplicate,
    "op10": brown.score,
}


@pytest.mark.parametrize("name", RUNS)
def test_empty_tables_and_repeated_rows(empty, repeated, name):
    assert RUNS[name](empty).count() == 0
    rows = RUNS[name](repeated).collect()
    assert len(rows) == 5 and sum(r.doc_id is None for r in rows) == 2
