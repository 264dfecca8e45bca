"""Token ids of the public word-level BPE vocabulary, fast enough for a corpus.

The ids are those of ``tokenizers`` with the same file. Words (split at ASCII white
space, which the file's normaliser and splitter never join) are looked up in a
bounded cache of packed ids. A missing word of plain letters is encoded by the
``tiktoken`` merge engine over the file's own merges: each word ends in the byte
0xFF, which UTF-8 never holds and which stands for the end-of-word mark. Merging by
the rank of the result equals merging by the rank of the pair as every vocabulary
entry is reachable by its own merges. Words outside that plain range, and texts that
hold a special token's string, go to ``tokenizers`` itself.
"""

from __future__ import annotations

import json
from functools import cache

import regex

VOCABULARY = "word_bpe_49k.json"
SPECIAL = (b"<|startoftext|>", b"<|endoftext|>")
#: Words of each of the two generations of a worker's cache (some 30 MB each); results don't depend on it.
CACHE_WORDS = 150_000
#: Plain letters end here (Latin Extended-B): no character up to it composes with another or changes length in lower case.
LAST_PLAIN = "\u024f"


def default_path() -> str:
    from latticework import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


def _byte_of_char() -> dict[str, int]:
    """The byte-level alphabet: printable bytes stand for themselves, the rest for 256, 257, ..."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class _Words(dict):
    """Word (bytes) -> its ids as little-endian 16-bit numbers (the vocabulary has fewer than 65,536)."""

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        super().__init__()
        self.whole = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, merges, end = spec["model"]["vocab"], spec["model"]["merges"], "</w>"
        byte_of = _byte_of_char()
        ranks, ids = {}, []
        for char, byte in sorted(byte_of.items(), key=lambda x: x[1]):
            ranks[bytes([byte])] = len(ids)
            ids.append(vocab[char])
        for char, byte in sorted(byte_of.items(), key=lambda x: x[1]):
            ranks[bytes([byte, 255])] = len(ids)
            ids.append(vocab[char + end])
        for pair in merges:
            token = "".join(pair if isinstance(pair, list) else pair.split(" "))
            raw = bytes(byte_of[c] for c in token.removesuffix(end)) + (b"\xff" if token.endswith(end) else b"")
            if raw not in ranks:
                ranks[raw] = len(ids)
                ids.append(vocab[token])
        self.piece = tiktoken.Encoding("words", pat_str=".+", mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece
        self.old: dict[bytes, bytes] = {}
        self.packed = [i.to_bytes(2, "little") for i in ids]
        self.ending = {c: self._by_library(c) for c in ".,!?:;"}
        self.split = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"]).findall
        self.odd = regex.compile("[^!-~¡-\u012f\u0131-ɏ]").search
        for sample in ("Hello, the world's 42nd", "élève Straße ñandú", "a" * 40, "x%%%&&&12"):
            if b"".join(self[w] for w in sample.encode().split()) != self._by_library(sample):
                raise RuntimeError("the fast encoder disagrees with the tokenizer file")

    def _by_library(self, text: str) -> bytes:
        return b"".join(i.to_bytes(2, "little") for i in self.whole.encode(text, add_special_tokens=False).ids)

    def _letters(self, text: str) -> bytes:
        return b"".join([self.packed[r] for r in self.piece(text.lower().encode() + b"\xff")])

    def __missing__(self, word: bytes) -> bytes:
        out = self.old.get(word)
        if out is None:
            text = word.decode()
            plain = text.isascii() or (max(text) <= LAST_PLAIN and "İ" not in text)
            if plain and text.isalpha():
                out = self._letters(text)
            elif plain and text[-1] in self.ending and text[:-1].isalpha():
                out = self._letters(text[:-1]) + self.ending[text[-1]]
            elif self.odd(text):
                out = self._by_library(text)
            else:
                out = b"".join([self.packed[r] for p in self.split(text.lower()) for r in self.piece(p.encode() + b"\xff")])
        if len(word) <= 64:
            if len(self) >= CACHE_WORDS:
                self.old = dict(self)
                self.clear()
            self[word] = out
        return out


class Encoder:
    def __init__(self, path: str | None = None):
        self.words = _Words(path or default_path())

    def __call__(self, text: bytes) -> bytes:
        """The ids of a whole text as packed 16-bit numbers."""
        if SPECIAL[0] in text or SPECIAL[1] in text:
            return self.words._by_library(text.decode())
        return b"".join(map(self.words.__getitem__, text.split()))


@cache
def encoder(path: str | None = None) -> Encoder:
    """The encoder of this process; workers keep it from task to task."""
    return Encoder(path)
