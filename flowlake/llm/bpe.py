"""Byte-pair encoding and decoding by a trie of distinct words (operator 1).

The words of a batch that are new are inserted, in order, into a trie of byte symbols; a depth-first walk
carries at every node the last token of the encoding of the node's prefix. That token is the only vocabulary
entry that ends the prefix and keeps its border to the encoding of what stands before it: so each shared
prefix is encoded once, and a word's ids are read back along its path.

Nulls count as empty texts (no tokens, both digests those of the empty string). Repeated rows give repeated
results, extra columns are left out.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import bound_batches, pieces, release, table

#: Words kept encoded in a Python worker; beyond it only those of the batch at hand stay (memory only, results are the same).
KEEP_WORDS = 200_000
#: Borders and prefixes kept in a Python worker; beyond it the store is emptied.
KEEP_BORDERS = 500_000
#: Bytes of texts encoded together.
CHUNK = 2 << 20
#: Trie nodes up to this depth stay from batch to batch.
NEAR_ROOT = 6

# Fixed values of the tokenizer: contractions; the letters, numbers and spaces below U+0250.
CONTRACTIONS = "'s|'t|'re|'ve|'m|'ll|'d"
LETTERS = "a-zA-ZªµºÀ-ÖØ-öø-ɏ"
NUMBERS = "0-9²³¹¼½¾"
BLANKS = "\t-\r \x85\xa0"
NEAR = re.compile(f"{CONTRACTIONS}|[{LETTERS}]+|[{NUMBERS}]|[^{LETTERS}{NUMBERS}{BLANKS}]+")
ANY = regex.compile(rf"{CONTRACTIONS}|\p{{L}}+|\p{{N}}|[^\p{{White_Space}}\p{{L}}\p{{N}}]+")
FAR_CHARACTER = re.compile("[^\x00-ɏ]")


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte: printable Latin-1 for itself, the others from U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out, extra = [""] * 256, 0
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b] = chr(256 + extra)
            extra += 1
    return out


class Codec:
    """Encoder and decoder of one tokenizer file with end-of-word tokens."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.vocab: dict[str, int] = spec["model"]["vocab"]
        self.names = {i: t for t, i in self.vocab.items()}
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names |= {i: t for t, i in self.special.items()}
        self.end = spec["model"]["end_of_word_suffix"]
        self.rank = {tuple(m.split(" ") if isinstance(m, str) else m): r for r, m in enumerate(spec["model"]["merges"])}
        self.split_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        symbols = byte_symbols()
        self.to_symbols = {i: s for i, s in enumerate(symbols)}  # for str.translate of Latin-1 decoded bytes
        # Trie symbols are one character each; a token's last symbol with the end mark becomes one of a shifted range.
        self.close = 0x400
        self.pieces: dict[str, str] = {}
        for token in self.vocab:
            self.pieces[self._flat(token)] = token
        self.ids_of = {flat: self.vocab[token] for flat, token in self.pieces.items()}
        #: Everything that a token can end in.
        self.tails = {flat[k:] for flat in self.pieces for k in range(len(flat))}
        flat = {token: f for f, token in self.pieces.items()}
        self.flat_rank = {(flat[x], flat[y]): r for (x, y), r in self.rank.items()}
        #: How each token was made: rank and halves.
        self.made = {x + y: (r, x, y) for (x, y), r in self.flat_rank.items()}
        self.border: dict[int, bool] = {}  # by both ids in one number
        self.whole: dict[str, bool] = {}
        self.near: dict[str, str] = {}
        #: By word (or id of a special token): its ids, and the strings of its tokens, each joined by a space.
        self.ids: dict[str | int, str] = {}
        self.strings: dict[str | int, str] = {}

    def _flat(self, token: str) -> str:
        if token.endswith(self.end) and len(token) > len(self.end):
            body = token[: -len(self.end)]
            return body[:-1] + chr(ord(body[-1]) + self.close)
        return token

    def _mark(self, symbol: str) -> str:
        return symbol if ord(symbol) < self.close else chr(ord(symbol) - self.close) + self.end

    def merge(self, flat: str) -> list[str]:
        """Plain merging by rank: decides borders of two tokens, and serves the tests as a second way."""
        parts = [self._mark(s) for s in flat]
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: self.rank.get((parts[i], parts[i + 1]), 1 << 60))
            pair = (parts[best], parts[best + 1])
            if pair not in self.rank:
                break
            out, i = [], 0
            while i < len(parts):
                if i + 1 < len(parts) and (parts[i], parts[i + 1]) == pair:
                    out.append(parts[i] + parts[i + 1])
                    i += 2
                else:
                    out.append(parts[i])
                    i += 1
            parts = out
        return parts

    def _holds(self, left: str, right: str) -> bool:
        """Do two (flat) tokens stay as they are when they stand side by side.

        Their merges are taken back, latest first; at each point a merge across the border that would have
        come before the one just taken back (of equal rank: that stands further left) breaks the border.
        """
        made, rank, limit = self.made, self.flat_rank, len(self.flat_rank)
        while True:
            if rank.get((left, right), limit) < limit:
                return False
            (l_rank, _, l_half), (r_rank, r_half, _) = made.get(left, (-1, "", "")), made.get(right, (-1, "", ""))
            if l_rank < 0 and r_rank < 0:
                return True
            if l_rank > r_rank:
                limit, left = l_rank, l_half
            else:
                limit, right = r_rank + 1, r_half

    def _alone(self, piece: str) -> bool:
        return self.merge(piece) == [self.pieces[piece]]

    def encode_words(self, words: set[str]) -> dict[str, list[int]]:
        """Ids of distinct words. Sorted words visit the trie depth first: a word shares the nodes of its common prefix with the one before."""
        paths = {self._path(w): w for w in words}
        out, last, before = {}, [""], ""
        ids_of, tails, border, whole, near = self.ids_of, self.tails, self.border, self.whole, self.near
        for store in (near, border):
            if len(store) > KEEP_BORDERS:
                store.clear()
        for path in sorted(paths):
            shared, most = 0, min(len(before), len(path))
            while shared < most and before[shared] == path[shared]:
                shared += 1
            del last[shared + 1 :]
            for i in range(shared + 1, len(path) + 1):
                if i <= NEAR_ROOT and (piece := near.get(path[:i])):
                    last.append(piece)
                    continue
                n = 1
                while True:  # from short to long, while some token ends so
                    piece = path[i - n : i]
                    if piece not in tails:
                        raise ValueError(f"no token ends {path[:i]!r}")
                    if piece in ids_of:
                        if n == i:
                            ok = whole.get(piece)
                            if ok is None:
                                ok = whole[piece] = self._alone(piece)
                        else:
                            key = ids_of[last[i - n]] << 32 | ids_of[piece]
                            ok = border.get(key)
                            if ok is None:
                                ok = border[key] = self._holds(last[i - n], piece)
                        if ok:
                            last.append(piece)
                            if i <= NEAR_ROOT:
                                near[path[:i]] = piece
                            break
                    n += 1
                    if n > i:
                        raise ValueError(f"no token ends {path[:i]!r}")
            ids, i = [], len(path)
            while i:
                piece = last[i]
                ids.append(ids_of[piece])
                i -= len(piece)
            out[paths[path]] = ids[::-1]
            before = path
        return out

    def _path(self, word: str) -> str:
        if word.isascii() and word.isprintable():
            return word[:-1] + chr(ord(word[-1]) + self.close)
        s = word.encode("utf-8").decode("latin-1").translate(self.to_symbols)
        return s[:-1] + chr(ord(s[-1]) + self.close)

    def split(self, text: str) -> list[str]:
        """Normalised words of a text without special tokens."""
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        text = text.lower()
        return (ANY if FAR_CHARACTER.search(text) else NEAR).findall(text)

    def parts(self, text: str) -> list[str | int]:
        """Words and the ids of special tokens, in order."""
        if self.split_special is None or "<|" not in text:
            return self.split(text)
        out: list[str | int] = []
        for k, s in enumerate(self.split_special.split(text)):
            out += [self.special[s]] if k % 2 else self.split(s)
        return out

    def learn(self, batch: list[list[str | int]]) -> None:
        used = set().union(*batch)
        if len(self.ids) > KEEP_WORDS:
            stay = used.intersection(self.ids)
            self.ids = {w: self.ids[w] for w in stay}
            self.strings = {w: self.strings[w] for w in stay}
        new = used.difference(self.ids)
        got = {i: [i] for i in new if isinstance(i, int)}
        got |= self.encode_words(new.difference(got))
        for w, ids in got.items():
            self.ids[w] = " ".join(map(str, ids))
            self.strings[w] = " ".join([self.names[i] for i in ids])

    def forget(self) -> None:
        """Empty the stores of words and prefixes; a task's words are mostly its own."""
        self.ids, self.strings, self.near = {}, {}, {}

    def decode(self, ids: list[int]) -> str:
        """The tokenizer file names no decoder: the tokens' strings, with a space between them."""
        return " ".join(self.names[i] for i in ids)


@cache
def codec(path: str) -> Codec:
    return Codec(path)


def _lists(ids: list[str], counts: list[int]) -> pa.Array:
    """Printed ids as lists of integers."""
    flat = pa.array(list(map(int, " ".join(ids).split())), pa.int32())
    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *counts]), pa.int32()), flat)


def _encode(path: str, batches: Iterator[pa.RecordBatch], full: bool) -> Iterator[pa.RecordBatch]:
    c = codec(path)
    for batch in batches:
        for piece in pieces(batch, [1], CHUNK):
            parts = [c.parts(t or "") for t in piece.column(1).to_pylist()]
            c.learn(parts)
            ids = [" ".join(map(c.ids.__getitem__, p)) for p in parts]
            decoded = [" ".join(map(c.strings.__getitem__, p)) for p in parts]
            counts = [s.count(" ") + 1 if s else 0 for s in ids]
            sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
            cols = [piece.column(0), pa.array(counts, pa.int64())]
            cols += [_lists(ids, counts), pa.array(decoded)] if full else [pa.array(map(sha, ids)), pa.array(map(sha, decoded))]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n_tokens", *(("ids", "decoded") if full else ("ids_sha256", "decoded_sha256"))])
    c.forget()
    release()


def encode(docs: DataFrame, path: str, full: bool = True) -> DataFrame:
    """(doc_id, n_tokens, ids, decoded) of every text; with full=False digests stand for ids and decoded text."""
    bound_batches(docs.sparkSession)
    out = "ids array<int>, decoded string" if full else "ids_sha256 string, decoded_sha256 string"
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lambda it: _encode(path, it, full), f"doc_id long, n_tokens long, {out}")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from flowlake import _tokenizer_assets

    return encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), full=False)
