"""Byte-level BPE by traversal of a prefix-sharing trie.

A sequence of tokens is what BPE makes of its bytes exactly when each two neighbours are what BPE makes of theirs. So
the encoding of every prefix of a word ends in the one token that fits behind the encoding of a shorter prefix, and
that last token is all the state a prefix needs. The distinct words of a batch go into a trie over their bytes; a
depth-first walk gives each node its last token once, however many words share the prefix, and a word's ids are read off
backwards from its node. Words come from the tokenizer's own pattern; strings of added tokens are cut out before.

Defined cases: null text is the empty text with no ids; a text may be of any length (a single word's work is linear in it);
repeated rows give equal rows; an empty table gives an empty table. ``path`` of the vocabulary file is a parameter; a file that
asks for another pre-tokenizer, a normalizer or merges of another kind is refused.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.shared import as_bytes, slices

# The pattern of byte-level pre-tokenizers.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
KEEP = 150_000  # words whose ids a worker remembers
KEEP_BYTES = 8 << 20  # of those words
PAIRS = 200_000  # pairs of tokens that it remembers as fitting or not
SLICE = 2 << 20  # bytes of text that are encoded at a time


def _byte_of_char() -> dict[str, int]:
    """Printable Latin-1 characters stand for their own byte; the other bytes take 256, 257, ... in order."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(own)]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


class Vocabulary:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self._accept(spec)
        model, byte = spec["model"], _byte_of_char()
        vocab = model["vocab"]
        self.bytes_of = {i: bytes(byte[c] for c in t) for t, i in vocab.items()}
        most = max(vocab.values(), default=-1) + 1
        self.rank: dict[int, int] = {}  # left << 32 | right -> rank << 32 | merged id
        self.order, self.left, self.right = [-1] * most, [-1] * most, [-1] * most  # by merged id; -1: a single byte
        for n, m in enumerate(model["merges"]):
            a, b = m if isinstance(m, list) else m.split(" ")
            x, y, made = vocab[a], vocab[b], vocab[a + b]
            if x << 32 | y not in self.rank:
                self.rank[x << 32 | y] = n << 32 | made
                if self.order[made] < 0:
                    self.order[made], self.left[made], self.right[made] = n, x, y
        self.pattern = regex.compile(PATTERN)
        self._fits: dict[int, bool] = {}
        self._known_whole = bytearray(most)
        #: Tokens by their last bytes: a trie of reversed tokens, node << 8 | byte -> child; the token that ends at a node, or -1.
        self.step: dict[int, int] = {}
        self.token_at = [-1]
        for i, token in self.bytes_of.items():
            node = 0
            for b in reversed(token):
                child = self.step.setdefault(node << 8 | b, len(self.token_at))
                if child == len(self.token_at):
                    self.token_at.append(-1)
                node = child
            self.token_at[node] = i
        self.added = {t["content"]: t["id"] for t in spec.get("added_tokens") or []}
        self.bytes_of |= {i: t.encode() for t, i in self.added.items()}
        self.cut = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.added, key=len, reverse=True)) + ")") if self.added else None

    @staticmethod
    def _accept(spec: dict) -> None:
        """Refuse a vocabulary file that asks for something else than byte-level BPE with the plain pattern."""
        model, pre = spec["model"], spec.get("pre_tokenizer") or {}
        odd = [
            ("model.type", model.get("type", "BPE") != "BPE"),
            ("normalizer", spec.get("normalizer") is not None),
            ("pre_tokenizer", pre.get("type") != "ByteLevel" or pre.get("add_prefix_space", False) or not pre.get("use_regex", True)),
            *[(f"model.{k}", bool(model.get(k))) for k in ("dropout", "ignore_merges", "byte_fallback", "continuing_subword_prefix", "end_of_word_suffix")],
            ("added_tokens", any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") for t in spec.get("added_tokens") or [])),
        ]
        if found := [name for name, bad in odd if bad]:
            raise ValueError(f"not supported in this vocabulary file: {', '.join(found)}")

    def fits(self, left: int, right: int) -> bool:
        """Does BPE leave these two tokens beside each other?

        Undo the later of the merges that face the border, again and again: a merge across the border that came before
        what has been undone would have won.
        """
        key = left << 32 | right
        if (known := self._fits.get(key)) is not None:
            return known
        ok = self._undone(left, right, 1 << 62, False)
        if len(self._fits) >= PAIRS:
            self._fits.clear()
        self._fits[key] = ok
        return ok

    def _undone(self, a: int, b: int, limit: int, own: bool) -> bool:
        """own: the border's own merge, of rank ``limit``, does not count; nothing older may cross the border."""
        rank, order = self.rank, self.order
        while True:
            across = rank.get(a << 32 | b)
            if not own and across is not None and across >> 32 < limit:
                return False
            own = False
            ra, rb = order[a], order[b]
            if ra < 0 and rb < 0:
                return True
            # of two equal merges the left one is made first, so the right one is undone first
            if ra > rb:
                limit, a = ra, self.right[a]
            else:
                limit, b = rb + 1, self.left[b]

    def last_token(self, text: bytes, end: int, states: list[int]) -> int:
        """The last token of BPE(text[:end]); states[i]: that of text[:i], 0 < i < end."""
        node, i, step, token_at, whole = 0, end, self.step, self.token_at, self._known_whole
        while i > 0 and (node := step.get(node << 8 | text[i - 1])) is not None:
            i -= 1
            id_ = token_at[node]
            if id_ >= 0 and (whole[id_] or self._whole(id_)) == 1 and (i == 0 or self.fits(states[i], id_)):
                return id_
        raise ValueError("bytes outside the vocabulary")

    def _whole(self, token: int) -> int:
        """1: the token is what BPE makes of its own bytes; 2: it isn't."""
        if not self._known_whole[token]:
            if self.order[token] < 0:
                ok = len(self.bytes_of[token]) == 1
            else:
                x, y = self.left[token], self.right[token]
                ok = self._whole(x) == self._whole(y) == 1 and self._undone(x, y, self.order[token], True)
            self._known_whole[token] = 1 if ok else 2
        return self._known_whole[token]

    def encode_words(self, distinct: Iterable[bytes]) -> dict[bytes, bytes]:
        """Ids of each word as little-endian 32-bit integers, by one depth-first walk of the words' trie.

        In byte order neighbours in the trie's walk are neighbours in the list, so the path from the root is the only
        part of the trie that is held: on to the next word, it is cut back to the shared prefix and then extended.
        """
        out: dict[bytes, bytes] = {}
        path, states = b"", [-1]  # states[i]: last token of the node that spells path[:i]
        tokens = self.bytes_of
        for word in sorted(distinct):
            shared, most = 0, min(len(path), len(word))
            while shared < most and path[shared] == word[shared]:
                shared += 1
            del states[shared + 1 :]
            for end in range(shared + 1, len(word) + 1):
                states.append(self.last_token(word, end, states))
            path = word
            ids, at = [], len(word)
            while at:
                ids.append(states[at])
                at -= len(tokens[states[at]])
            out[word] = np.array(ids[::-1], "<u4").tobytes()
        return out


class Coder:
    """Encodes and decodes texts with a bounded memory of words."""

    def __init__(self, path: str, keep: int = KEEP):
        self.vocabulary, self.known, self.keep, self.held = Vocabulary(path), {}, keep, 0

    def encode(self, texts: list[str]) -> list[bytes]:
        v, known = self.vocabulary, self.known
        find, cut = v.pattern.findall, v.cut
        split: list[list[str]] = []
        for t in texts:
            if cut is not None and any(a in t for a in v.added):
                split.append([w for part in cut.split(t) for w in ([part] if part in v.added else find(part))])
            else:
                split.append(find(t))
        if len(known) > self.keep or self.held > KEEP_BYTES:
            known.clear()
            self.held = 0
        new = {w for words in split for w in words if w not in known}
        special = {w for w in new if w in v.added}
        if special:
            known.update({w: np.array([v.added[w]], "<u4").tobytes() for w in special})
            new -= special
        if new:
            raw = {w: w.encode("utf-8", "surrogatepass") for w in new}
            coded = v.encode_words(set(raw.values()))
            known.update({w: coded[b] for w, b in raw.items()})
            self.held += sum(map(len, raw.values()))
        get = known.__getitem__
        return [b"".join(map(get, words)) for words in split]

    def decode(self, ids: bytes) -> str:
        get = self.vocabulary.bytes_of.__getitem__
        return b"".join(map(get, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


@lru_cache(maxsize=2)
def coder(path: str) -> Coder:
    return Coder(path)


def _texts(column: pa.Array) -> list[str]:
    return [t.decode("utf-8", "replace") for t in as_bytes(column).to_pylist()]


def encoded(docs: DataFrame, path: str) -> DataFrame:
    """docs (doc_id, text) -> (doc_id, ids binary): token ids as little-endian unsigned 32-bit integers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(path)
        for b in batches:
            for part in slices(b, 1, SLICE):
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(c.encode(_texts(part.column(1))), pa.binary())], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, ids binary")


def decoded(rows: DataFrame, path: str) -> DataFrame:
    """rows (doc_id, ids binary) -> (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(path)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.decode(x) for x in b.column(1).to_pylist()], pa.string())], ["doc_id", "text"])

    return rows.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str, with_ids: bool = False) -> DataFrame:
    """docs (doc_id, text) -> (doc_id, n_tokens, ids_sha256, decoded_sha256[, ids]), all in one pass of one worker a task."""
    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(path)
        for b in batches:
            for part in slices(b, 1, SLICE):
                ids = c.encode(_texts(part.column(1)))
                back = [hashlib.sha256(c.decode(x).encode()).hexdigest() for x in ids]
                arrays = [part.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()), pa.array(back, pa.string())]
                yield pa.RecordBatch.from_arrays([*arrays, *[pa.array(ids, pa.binary())] * with_ids], names)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids)


def default_path() -> str:
    from cubeforge import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op7_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet"), default_path())
