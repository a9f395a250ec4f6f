import random
import struct
import zlib
from collections import Counter, defaultdict

import pytest
from tokenizers import Tokenizer

from recurra.llm import packing, token_counts
from recurra.llm.bpe import WholeTexts, WholeTokens, resolve

NAME = "byte_bpe_50k.json"
STRANGE = ["", "a<|endoftext|> b", "<|endoftext|>", "  \n\n x  y 's don't 12٣4 ½ ​漢字 \U0001f600", "\x00\x85 　 z", " <|endoftext|><|endoftext|>", "\r\n\t  \r\n a", "x" * 3000, "ǅ Ⅷ ² ń"]


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(resolve(NAME))


def ids(library, text):
    return library.encode(text or "", add_special_tokens=False).ids


def test_both_encoders_equal_the_library(library, odd_rows):
    texts = STRANGE + [r[1] for r in odd_rows]
    want = [struct.pack(f"<{len(i)}I", *i) for i in (ids(library, t) for t in texts)]
    assert WholeTokens.load(NAME).packed(texts) == want
    assert WholeTexts.load(NAME).packed(texts) == want


def test_whole_tokens_are_proven(library):
    table = WholeTokens.load(NAME).whole
    assert len(table) > 45_000
    for text in random.Random(1).sample(sorted(table), 300):
        assert struct.pack("<I", *ids(library, text)) == table[text]


def test_streamed_long_text(library):
    text = "word and <|endoftext|> more, " * 90_000
    assert len(WholeTokens.load(NAME).packed([text])[0]) // 4 == len(ids(library, text))


def test_token_counts(library, odd, odd_wide, odd_rows, nothing):
    for df in (odd, odd_wide):
        got = Counter((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.token_counts(df).collect())
        want = Counter((d, len((t or "").encode()), len(ids(library, t)), len(ids(library, t)) > 1024) for d, t, *_ in odd_rows)
        assert got == want
    assert token_counts.token_counts(nothing).collect() == []


@pytest.mark.parametrize("name", ["piece_bpe_32k.model", "word_bpe_49k.json"])
def test_other_vocabularies(name):
    if name.endswith(".model"):
        import sentencepiece

        want = [len(sentencepiece.SentencePieceProcessor(model_file=resolve(name)).encode(t)) for t in STRANGE]
    else:
        want = [len(Tokenizer.from_file(resolve(name)).encode(t, add_special_tokens=False).ids) for t in STRANGE]
    assert token_counts.counter(name)(STRANGE) == want


def check_packing(rows, texts, library, capacity=1024):
    placed, seen = defaultdict(list), defaultdict(list)
    for r in rows:
        placed[r.sequence_id].append((r.offset, r.length))
        seen[r.doc_id].append((r.piece, r.start, r.length, r.ids_crc32))
    for parts in placed.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    want = defaultdict(list)
    for d, t in texts:
        all_ids, at, k = [*ids(library, t), 2], 0, 0
        while at < len(all_ids):
            size = (len(all_ids) % capacity or capacity) if not at else capacity
            part = all_ids[at : at + size]
            want[d].append((k, at, size, zlib.crc32(struct.pack(f"<{size}I", *part))))
            at, k = at + size, k + 1
    assert {d: sorted(v) for d, v in seen.items()} == {d: sorted(v) for d, v in want.items()}
    return len(placed)


def test_packing(library, odd, odd_wide, odd_rows, nothing):
    for df in (odd, odd_wide):
        rows = packing.pack(packing.pieces(df)).collect()
        bins = check_packing(rows, [(r[0], r[1]) for r in odd_rows], library)
        hist = Counter(r.length for r in rows)
        assert packing.lower_bound(hist, 1024) <= bins <= sum(m for _, m in packing.best_fit(hist, 1024))
    assert packing.pack(packing.pieces(nothing)).collect() == []


@pytest.mark.parametrize("seed", range(4))
def test_plans_are_whole_and_never_worse_than_best_fit(seed):
    rng = random.Random(seed)
    hist = Counter(rng.randint(100, 700) for _ in range(2000))
    plan = packing.complete(hist, 1024, 2000)
    used = Counter()
    for content, times in plan:
        assert sum(content) <= 1024
        for n in content:
            used[n] += times
    bins = sum(m for _, m in plan)
    assert used == hist and packing.lower_bound(hist, 1024) <= bins <= sum(m for _, m in packing.best_fit(hist, 1024))


def test_small_plans_are_optimal():
    def fewest(items, capacity):
        best = [len(items)]

        def place(i, bins):
            if len(bins) >= best[0]:
                return
            if i == len(items):
                best[0] = len(bins)
                return
            for k in range(len(bins)):
                if bins[k] + items[i] <= capacity:
                    place(i + 1, [*bins[:k], bins[k] + items[i], *bins[k + 1 :]])
            place(i + 1, [*bins, items[i]])

        place(0, [])
        return best[0]

    rng = random.Random(5)
    for _ in range(40):
        items = sorted((rng.randint(2, 9) for _ in range(9)), reverse=True)
        assert sum(m for _, m in packing.complete(Counter(items), 12, 5000)) == fewest(items, 12)


LONG_RUNS = {"blanks": " " * 5_000_000, "newlines": "\n" * 5_000_000, "letters": "a" * 5_000_000, "digits": "7" * 5_000_000, "marks": "=-" * 1_000_000}


@pytest.mark.parametrize("name", LONG_RUNS)
def test_long_runs_equal_the_library(library, name):
    text = "start " + LONG_RUNS[name] + " end"
    want = struct.pack(f"<{len(i := ids(library, text))}I", *i)
    assert WholeTexts.load(NAME).packed([text]) == [want] and WholeTokens.load(NAME).packed([text]) == [want]


def test_added_tokens_that_take_blanks_are_refused(tmp_path):
    import json

    with open(resolve(NAME), encoding="utf-8") as f:
        spec = json.load(f)
    spec["added_tokens"][0]["lstrip"] = True
    path = tmp_path / "own.json"
    path.write_text(json.dumps(spec), encoding="utf-8")
    for kind in (WholeTokens, WholeTexts):
        with pytest.raises(ValueError):
            kind(str(path))
    assert token_counts.counter(str(path))(STRANGE) == [len(Tokenizer.from_file(str(path)).encode(t, add_special_tokens=False).ids) for t in STRANGE]
