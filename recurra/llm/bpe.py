"""Byte-level BPE through a table of proven whole tokens.

Byte-level BPE never merges across pre-tokens, so a text's ids are the ids of its pre-tokens in order. For every vocabulary
string it is proved once, with the library itself, whether the string alone is one pre-token that encodes as one id. Such
pre-tokens are looked up; only the others are merged, each distinct one once per batch and worker.
"""

from __future__ import annotations

import json
import os
import struct
from array import array
from collections.abc import Iterator
from itertools import islice

import regex

#: Fixed value: the pre-token pattern of the byte-level vocabularies.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
CACHED = 400_000  # merged pre-tokens that a worker remembers
CACHED_CHARS = 48  # longer ones are merged again each time, which bounds the memory of the cache
BLOCK = 200_000  # pre-tokens of one text held at once
LONG = 200_000  # characters; longer texts are encoded in blocks, since the compiled pattern recurses along runs of blanks


def resolve(name: str) -> str:
    """The file of a public tokenizer, by name or as a path of one's own."""
    if os.path.sep in name:
        return name
    from recurra import _tokenizer_assets

    return _tokenizer_assets.path(name)


def read_spec(name: str) -> dict:
    """The file of a plain byte-level BPE vocabulary; refuses others, and added tokens that take in the blanks around them."""
    with open(resolve(name), encoding="utf-8") as f:
        spec = json.load(f)
    pre = spec.get("pre_tokenizer") or {}
    plain = spec["model"]["type"] == "BPE" and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not spec.get("normalizer")
    if not plain or any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") for t in spec["added_tokens"]):
        raise ValueError(f"{name} is not a plain byte-level BPE vocabulary")
    return spec


def byte_alphabet() -> dict[str, int]:
    """Printable stand-in of each byte in byte-level vocabularies: visible bytes stand for themselves, the rest follow from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


class WholeTokens:
    """Ids or counts of whole texts as the tokenizers library gives them for a byte-level BPE file."""

    _loaded: dict[str, WholeTokens] = {}

    def __init__(self, name: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        spec = read_spec(name)
        self.library = Tokenizer.from_file(resolve(name))
        self.encode = getattr(self.library, "encode_batch_fast", self.library.encode_batch)
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.special = {k: struct.pack("<I", v) for k, v in special.items()}
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(special, key=len, reverse=True))) + ")") if special else None
        self.pre = regex.compile(PRE_TOKEN)
        self.whole = self.prove(spec["model"]["vocab"])
        self.known = self.start()

    def start(self) -> dict[str, bytes]:
        """What is known before any text; special strings are looked up only where :meth:`split` has set them apart."""
        return self.whole | self.special

    @classmethod
    def load(cls, name: str) -> WholeTokens:
        if name not in cls._loaded:
            cls._loaded[name] = cls(name)
        return cls._loaded[name]

    def prove(self, vocab: dict[str, int]) -> dict[str, bytes]:
        """Vocabulary strings that are valid text, one pre-token and one id on their own."""
        alphabet, strings = byte_alphabet(), []
        for token in vocab:
            try:
                text = bytes(alphabet[c] for c in token).decode("utf-8")
            except (KeyError, UnicodeDecodeError):
                continue
            if text and self.pre.findall(text) == [text]:
                strings.append(text)
        coded = self.encode(strings, add_special_tokens=False)
        return {s: struct.pack("<I", e.ids[0]) for s, e in zip(strings, coded, strict=True) if len(e.ids) == 1}

    def merge(self, tokens: set[str]) -> dict[str, bytes]:
        todo = list(tokens)
        return {t: struct.pack(f"<{len(e.ids)}I", *e.ids) for t, e in zip(todo, self.encode(todo, add_special_tokens=False), strict=True)}

    def packed(self, texts: list[str | None]) -> list[bytes]:
        """Little-endian 32-bit ids of each text; null counts as empty."""
        findall, long = self.pre.findall, [len(t or "") > LONG for t in texts]
        pieces: list[list[str]] = []
        for text, big in zip(texts, long, strict=True):
            pieces.append([] if big or not text else findall(text) if not self.cut or not self.cut.search(text) else self.split(text))
        fresh: set[str] = set()
        for p in pieces:
            fresh.update(p)
        lookup = self.table(fresh)
        return [b"".join(self.stream(t)) if big else b"".join(map(lookup.__getitem__, p)) for t, p, big in zip(texts, pieces, long, strict=True)]

    def table(self, tokens: set[str]) -> dict[str, bytes]:
        known = self.known
        missing = tokens.difference(known)
        if not missing:
            return known
        merged = self.merge(missing)
        short = {k: v for k, v in merged.items() if len(k) <= CACHED_CHARS}
        if len(known) + len(short) > CACHED + len(self.whole):
            self.known = known = self.start() | {k: known[k] for k in tokens.intersection(known)}
        known.update(short)
        return known if len(short) == len(merged) else known | merged

    def split(self, text: str) -> list[str]:
        out: list[str] = []
        for part in self.cut.split(text):
            out.extend([part] if part in self.special else self.pre.findall(part))
        return out

    def stream(self, text: str) -> Iterator[bytes]:
        """A very long text, in blocks of pre-tokens."""
        for part in self.cut.split(text) if self.cut else [text]:
            if part in self.special:
                yield self.special[part]
                continue
            found = (m.group() for m in self.pre.finditer(part))
            while block := list(islice(found, BLOCK)):
                lookup = self.table(set(block))
                yield b"".join(map(lookup.__getitem__, block))


class WholeTexts:
    """Ids of whole texts by a compiled encoder over the same vocabulary.

    The encoder merges by rank, the library by its list of merges: they agree where the id of every merged token follows from
    its merge's place, which is checked when the file is read. Special strings are set apart first and give their own id. Very
    long texts go through :class:`WholeTokens`, block by block.
    """

    _loaded: dict[str, WholeTexts] = {}

    def __init__(self, name: str):
        import tiktoken

        spec = read_spec(name)
        vocab, merges, alphabet = spec["model"]["vocab"], spec["model"]["merges"], byte_alphabet()
        special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        pairs = ("".join(m if isinstance(m, list) else m.split(" ")) for m in merges)
        if any(vocab[p] != 256 + i for i, p in enumerate(pairs)):
            raise ValueError(f"the ids of {name} do not follow its merges")
        ranks = {bytes(alphabet[c] for c in token): i for token, i in vocab.items() if token not in special}
        self.name = name
        self.encoder = tiktoken.Encoding(name, pat_str=PRE_TOKEN, mergeable_ranks=ranks, special_tokens={})
        self.special = {k: struct.pack("<I", v) for k, v in special.items()}
        self.cut = regex.compile("(" + "|".join(map(regex.escape, sorted(special, key=len, reverse=True))) + ")") if special else None

    @classmethod
    def load(cls, name: str) -> WholeTexts:
        if name not in cls._loaded:
            cls._loaded[name] = cls(name)
        return cls._loaded[name]

    def plain(self, text: str) -> bytes:
        return array("I", self.encoder.encode_ordinary(text)).tobytes()

    def packed(self, texts: list[str | None]) -> list[bytes]:
        """Little-endian 32-bit ids of each text; null counts as empty."""
        return [b"" if not t else self.one(t) if len(t) <= LONG else b"".join(WholeTokens.load(self.name).stream(t)) for t in texts]

    def one(self, text: str) -> bytes:
        if not self.cut or not self.cut.search(text):
            return self.plain(text)
        return b"".join(self.special[part] if part in self.special else self.plain(part) for part in self.cut.split(text))
