import random
import re
from collections import Counter, defaultdict

import pytest

from recurra.llm import mixing, quality

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def target_by_rounds(sizes, weights=(1, 2, 3)):
    names = sorted((s for s in sizes if s is not None), key=lambda s: s.encode()) + ([None] if None in sizes else [])
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    target, left, capped = {s: 0.0 for s in names}, float(sum(sizes.values())), set()
    while left > 1e-9 and len(capped) < len(names):
        free = [s for s in names if s not in capped]
        share = left / sum(w[s] for s in free)
        left = 0.0
        for s in free:
            target[s] += share * w[s]
            if target[s] > 3 * sizes[s]:
                left += target[s] - 3 * sizes[s]
                target[s] = 3.0 * sizes[s]
                capped.add(s)
    return target


@pytest.mark.parametrize("wide", [False, True])
def test_mix(odd, odd_wide, odd_rows, wide):
    got = mixing.mix(odd_wide if wide else odd).collect()
    size = {(d, t): len(WORD.findall(t or "")) for d, t, *_ in odd_rows}
    by = defaultdict(int)
    for d, t, _, s, _ in odd_rows:
        by[s] += size[(d, t)]
    want = target_by_rounds(by)
    assert Counter((r.doc_id, r["size"], r.source_size) for r in got) == Counter((d, size[(d, t)], by[s]) for d, t, _, s, _ in odd_rows)
    source = {(d, size[(d, t)]): s for d, t, _, s, _ in odd_rows}
    taken, most = defaultdict(int), defaultdict(int)
    for r in got:
        s = source[(r.doc_id, r["size"])]
        assert r.taken % max(1, r["size"]) == 0 and 0 <= r.taken <= 3 * r["size"] and r.target == pytest.approx(want[s])
        taken[s] += r.taken
        most[s] = max(most[s], r["size"])
    assert all(abs(taken[s] - want[s]) <= most[s] for s in want)


def test_mix_repeats_and_empty(odd, nothing):
    one, two = (sorted(map(str, mixing.mix(odd).collect())) for _ in range(2))
    assert one == two and mixing.mix(nothing).collect() == []


def test_capped_source(spark):
    rows = [(k, "w " * 100, None, "a" if k < 98 else "c" if k == 98 else "b", 1) for k in range(100)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")).collect()
    assert {r.target for r in got if r.doc_id == 99} == {300.0} and {r.taken for r in got if r.doc_id in (98, 99)} == {300}
    assert sum(r.taken for r in got) == pytest.approx(10_000, abs=100)


def test_applied_mix_repeats_rows(odd_wide):
    times = Counter()
    for r in mixing.mix(odd_wide).collect():
        times[(r.doc_id, r["size"])] += r.times if r["size"] else 0
    rows = mixing.apply(odd_wide).collect()
    assert Counter((r.doc_id, len(WORD.findall(r.text))) for r in rows) == Counter({k: n for k, n in times.items() if n}) and mixing.apply(odd_wide).columns == odd_wide.columns


def brute(text):
    text = text or ""
    words = WORD.findall(text)
    grams = Counter(zip(words, words[1:], words[2:]))
    marked = {i + k for i, g in enumerate(zip(words, words[1:], words[2:])) if grams[g] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    failed = len(words) < 50 or 100 * len(marked) > 50 * len(words)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(marked), failed


def test_base_counts(spark, sf, odd, odd_wide, odd_rows, nothing):
    for df in (odd, odd_wide):
        got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality.judge(df).collect())
        assert got == Counter((d, *brute(t)) for d, t, *_ in odd_rows)
    assert quality.judge(nothing).collect() == []
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = {r.doc_id: brute(r.text) for r in docs.collect()}
    rows = quality.judge(docs).collect()
    assert {r.doc_id: (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in rows} == want
    assert not any(r.kept and r.base_failed for r in rows)


def test_verdicts_keep_labelled_good_documents(spark):
    sf = "/root/testdata/sf0.01"
    good = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").where("quality = 1").collect()}
    rows = quality.judge(spark.read.parquet(f"{sf}/documents.parquet")).collect()
    passed = [r for r in rows if r.doc_id in good and not r.base_failed]
    assert sum(r.kept for r in passed) >= 0.99 * len(passed)
    assert sum(not r.kept and not r.base_failed for r in rows) > 0


def test_keep_good_equals_judge(odd_wide):
    kept = Counter(r.doc_id for r in quality.judge(odd_wide).collect() if r.kept)
    out = quality.keep_good(odd_wide)
    assert out.columns == odd_wide.columns and Counter(r.doc_id for r in out.collect()) == kept


def test_byte_fallback():
    spelt = quality.ByteFallback.load(quality.FALLBACK)
    assert spelt.bytes("plain é ü") == 0 and spelt.bytes("\U0001f9ff a \U0001f9ff") == 8
    assert quality.entropy(b"") == 0.0 and quality.entropy(b"\1\0\0\0" * 4) == 0.0
    assert quality.script("abc") == "LATIN" and quality.script("дом дом x") == "CYRILLIC"


def test_garbled_text_is_rejected_and_mixed_languages_are_kept(spark):
    rng = random.Random(3)
    docs = [r.asDict() for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").collect()]
    good = {r.doc_id for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").where("quality = 1").collect()}
    by = defaultdict(list)
    for d in docs:
        if d["doc_id"] in good and 100 < len(d["text"].split()) < 400:
            by[d["lang"]].append(d["text"])
    extra = [(10_000 + k, " ".join("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(2, 9))) for _ in range(200)), "en") for k in range(20)]
    extra += [(20_000 + k, by["en"][k] + " " + by["es"][k][: len(by["en"][k]) // 2], "en") for k in range(min(10, len(by["es"])))]
    rows = spark.createDataFrame([(d["doc_id"], d["text"], d["lang"]) for d in docs] + extra, "doc_id long, text string, lang string")
    kept = {r.doc_id: r.kept for r in quality.judge(rows).collect()}
    assert sum(kept[d] for d, *_ in extra[:20]) == 0 and sum(kept[d] for d, *_ in extra[20:]) >= 9


def test_few_documents_are_judged_by_wider_bands(spark):
    """A language with one document has the bands of its script, drawn a little towards itself: no size of a cell switches them off."""
    rng = random.Random(4)
    docs = [(r.doc_id, r.text, "en") for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("lang = 'en'").collect()]
    junk = " ".join("".join(rng.choices("bcdfghjklmnpqrstvwxz", k=8)) for _ in range(250))
    kept = {r.doc_id: r.kept for r in quality.judge(spark.createDataFrame([*docs, (-1, junk, "xx"), (-2, docs[5][1], None)], "doc_id long, text string, lang string")).collect()}
    assert kept[-1] is False and kept[-2] == kept[docs[5][0]]
