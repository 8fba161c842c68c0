"""BPE encoding and decoding with a public vocabulary file.

Merging: the symbols of a word form a doubly linked list, a priority queue holds the
mergeable neighbours by merge rank, then place; entries whose symbols have changed since
are stale and skipped. Decoding: the vocabulary strings, joined as the file's decoder
says (with none: by one space).

The file's pipeline is followed exactly: special tokens are cut out of the raw text, the
rest is brought to NFC, white space collapsed, lower-cased, split into words, mapped to the
byte alphabet and merged. Words recur, so a task keeps the ids of the words and pieces it has
seen in two tables of at most ``KEEP`` bytes each: when the young one is full it becomes the old one, and what is
found in the old one moves to the young one, so frequent words stay. This costs time, never results.
Both are emptied at the end of a partition. A worker that Spark keeps holds the vocabulary alone.

Null texts count as empty; empty texts have no tokens. Nothing is truncated.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import struct
import unicodedata
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from uniqwin.llm.common import doc_texts, lean, table

#: White space by Unicode's White_Space property (fixed values).
SPACE = "\t-\r \x85\xa0  -     　"
#: What str.split() takes for white space although the property doesn't hold.
SEPARATORS = "\x1c\x1d\x1e\x1f"

#: Bytes of a table of words, and what an entry takes beside its characters and ids (measured: dict slot, string, bytes).
KEEP, ENTRY = 32_000_000, 190

SCHEMA = "doc_id long, n_tokens long, ids binary, ids_sha256 string, decoded string, decoded_sha256 string"


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from uniqwin import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_alphabet() -> dict[int, str]:
    """The printable character that stands for each byte: itself if it prints, else the next free one from U+0100."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    return {b: chr(b) for b in shown} | {b: chr(0x100 + i) for i, b in enumerate(x for x in range(256) if x not in set(shown))}


def merge_word(symbols: list[str], ranks: dict[tuple[str, str], int]) -> list[str]:
    """Merge neighbours in order of rank, leftmost first among equals, until no pair has a rank."""
    n = len(symbols)
    if n < 2:
        return symbols
    symbols = symbols[:]
    left, right = list(range(-1, n - 1)), [*range(1, n), -1]
    rank_of = ranks.get
    queue = [(rank, i, pair) for i, pair in enumerate(zip(symbols, symbols[1:], strict=False)) if (rank := rank_of(pair)) is not None]
    heapq.heapify(queue)
    while queue:
        _, i, (a, b) = heapq.heappop(queue)
        j = right[i]
        if symbols[i] != a or j < 0 or symbols[j] != b:
            continue  # stale: one of the two was merged meanwhile
        symbols[i], symbols[j] = new, _ = a + b, ""
        after = right[i] = right[j]
        if after >= 0:
            left[after] = i
            if (rank := rank_of(pair := (new, symbols[after]))) is not None:
                heapq.heappush(queue, (rank, i, pair))
        if (before := left[i]) >= 0 and (rank := rank_of(pair := (symbols[before], new))) is not None:
            heapq.heappush(queue, (rank, before, pair))
    return [s for s in symbols if s]


class Bpe:
    """Encoder and decoder for a ``tokenizers`` file of the kind word_bpe_49k.json (white space split, word ends)."""

    def __init__(self, path: str, keep: int = KEEP):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = dict(model["vocab"])
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.ranks = {m: i for i, m in enumerate(merges)}
        self.end = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.strings = {i: s for s, i in (self.vocab | self.special).items()}
        self.cut = re.compile("|".join(map(re.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        self.alphabet = byte_alphabet()
        pattern = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(pattern)
        self.spaces = regex.compile(f"[{SPACE}]+")
        self.young: dict[str, bytes] = {}  # ids of words and of pieces of several words
        self.old: dict[str, bytes] = {}
        self.keep, self.held = keep, 0

    def remember(self, key: str, ids: bytes) -> bytes:
        if len(key) < 100:
            size = ENTRY + len(key) + len(ids)
            if self.held + size > self.keep:
                self.old, self.young, self.held = self.young, {}, 0
            self.young[key] = ids
            self.held += size
        return ids

    def forget(self) -> None:
        self.old, self.young, self.held = {}, {}, 0

    def word(self, word: str) -> bytes:
        """Ids of one word as little-endian unsigned 32-bit integers."""
        if (out := self.young.get(word)) is not None:
            return out
        if (out := self.old.get(word)) is not None:
            return self.remember(word, out)
        symbols = [self.alphabet[b] for b in word.encode()]
        symbols[-1] += self.end
        ids = [self.vocab[s] for s in merge_word(symbols, self.ranks) if s in self.vocab]
        return self.remember(word, struct.pack(f"<{len(ids)}I", *ids))

    def chunk(self, chunk: str) -> bytes:
        """The same of a piece without white space, which holds one word or more."""
        if (out := self.old.get(chunk)) is not None:
            return self.remember(chunk, out)
        words = self.words.findall(chunk)
        if len(words) == 1:
            return self.word(words[0])
        return self.remember(chunk, b"".join([self.word(w) for w in words]))

    def decode(self, ids: bytes) -> str:
        return " ".join([self.strings[i] for i in struct.unpack(f"<{len(ids) // 4}I", ids) ])

    def plain(self, text: str) -> list[bytes]:
        """The ids of the pieces of a text without special tokens."""
        text = unicodedata.normalize("NFC", text).replace("Σ", "σ").lower()  # each character by itself: no final sigma
        odd = any(c in text for c in SEPARATORS)
        chunk = self.chunk
        return [self.young.get(c) or chunk(c) for c in (self.spaces.split(text) if odd else text.split()) if c]

    def encode(self, text: str) -> tuple[bytes, str, int]:
        """Ids as little-endian unsigned 32-bit integers, decoded text, number of ids."""
        pieces: list[bytes] = []
        at = 0
        for m in self.cut.finditer(text) if self.cut and "<|" in text else ():
            pieces += [*self.plain(text[at : m.start()]), struct.pack("<I", self.special[m[0]])]
            at = m.end()
        ids = b"".join(pieces + self.plain(text[at:] if at else text))
        return ids, self.decode(ids), len(ids) // 4


_LOADED: dict[str, Bpe] = {}


def loaded(path: str) -> Bpe:
    if path not in _LOADED:
        _LOADED[path] = Bpe(path)
    return _LOADED[path]


def encode_documents(docs: DataFrame, path: str | None = None, full: bool = True) -> DataFrame:
    """Per document: doc_id, n_tokens, ids_sha256, decoded_sha256, and with ``full`` the ids and decoded text themselves."""
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for whole in batches:
            for at in range(0, whole.num_rows, 512):  # bounds what a batch of long texts holds at once
                batch = whole.slice(at, 512)
                rows = []
                for text in batch.column(1):
                    ids, decoded, n = bpe.encode(text.as_py())
                    rows.append((n, ids if full else None, hashlib.sha256(ids).hexdigest(), decoded if full else None, hashlib.sha256(decoded.encode()).hexdigest()))
                kinds = (pa.int64(), pa.binary(), pa.string(), pa.string(), pa.string())
                cols = [pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)]
                yield pa.RecordBatch.from_arrays([batch.column(0), *cols], ["doc_id", "n_tokens", "ids", "ids_sha256", "decoded", "decoded_sha256"])

    return doc_texts(docs).mapInArrow(lean(run, lambda: loaded(path).forget()), SCHEMA)


def op9_bpe_queue(spark, sf_dir):
    """Token digests of the whole documents table."""
    return encode_documents(table(spark, sf_dir, "documents"), full=False).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
