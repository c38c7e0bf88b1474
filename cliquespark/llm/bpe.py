"""Byte-level BPE encoding and decoding with a hierarchical-bitmap rank queue.

Inside one pre-token the merge to do next is the leftmost of the lowest rank.  Positions of a linked list wait in one bucket per rank; a
bitmap of two levels, 256-fold at the lower, tells which buckets hold anything, and find-first-set walks it down to the lowest.  A merge pushes
the two new pairs and leaves old entries behind; they are skipped when they come up stale.  Work is near linear in the pre-token, which is
what very long ones need.

A text is cut before white space that follows other characters.  No match of the pattern crosses such a cut, so pieces are split, merged and
cached on their own; the cache is bounded per worker and holds exact results only.

Defined results: null is the empty text, which has no tokens and decodes to no bytes; no special tokens; texts of any length are encoded
whole; repeated rows are equal; other columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from heapq import heappop, heappush

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from . import common as C

#: Unicode White_Space, as a character class.
SPACE = r"\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
PIECE = re.compile(f"[{SPACE}]*[^{SPACE}]+|[{SPACE}]+")
#: Entries of one generation of the cache, two of which are held; longer pieces are not kept.
CACHED, CACHED_LENGTH = 500_000, 48


def merged(token: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one pre-token.  The queue's steps stand inline: they are the hot loop of the operator."""
    if (whole := ranks.get(token)) is not None:
        return [whole]
    n = len(token)
    rank_of = ranks.get
    end = list(range(1, n + 1))  # end[i]: end of the symbol that begins at byte i
    before = list(range(-1, n - 1))
    due: list[int | None] = [None] * n  # rank of the pair whose left symbol begins at i
    buckets: dict[int, list[int]] = {}
    words: dict[int, int] = {}  # 256 ranks each: which of their buckets hold anything
    top = 0  # which of the words are not 0

    for i in range(n - 1):
        rank = rank_of(token[i: i + 2])
        if rank is not None:
            due[i] = rank
            if rank in buckets:
                buckets[rank].append(i)
            else:
                buckets[rank] = [i]
                a = rank >> 8
                words[a] = words.get(a, 0) | 1 << (rank & 255)
                top |= 1 << a
    while top:
        a = (top & -top).bit_length() - 1
        word = words[a]
        bit = word & -word
        r = (a << 8) + bit.bit_length() - 1
        bucket = buckets[r]
        if len(bucket) > 1:
            i = heappop(bucket)
        else:
            i = bucket[0]
            del buckets[r]
            words[a] = word = word ^ bit
            if not word:
                top &= top - 1
        if due[i] != r:
            continue  # stale: one of the two symbols has grown or gone since
        j = end[i]
        k = end[j]
        end[i] = k
        due[j] = None
        h = before[i]
        if k < n:
            before[k] = i
            due[i] = rank = rank_of(token[i: end[k]])
            if rank is not None:
                if rank in buckets:
                    heappush(buckets[rank], i)
                else:
                    buckets[rank] = [i]
                    a = rank >> 8
                    words[a] = words.get(a, 0) | 1 << (rank & 255)
                    top |= 1 << a
        else:
            due[i] = None
        if h >= 0:
            due[h] = rank = rank_of(token[h: k])
            if rank is not None:
                if rank in buckets:
                    heappush(buckets[rank], h)
                else:
                    buckets[rank] = [h]
                    a = rank >> 8
                    words[a] = words.get(a, 0) | 1 << (rank & 255)
                    top |= 1 << a
    out, i = [], 0
    while i < n:
        k = end[i]
        out.append(ranks[token[i: k]])
        i = k
    return out


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class Codec:
    """Encodes texts to ids (packed little-endian unsigned 32-bit) and back to bytes."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, cached: int = CACHED):
        self.ranks, self.pattern, self.cached = ranks, regex.compile(pattern), cached
        self.vocabulary = [b""] * (max(ranks.values(), default=-1) + 1)
        for token, rank in ranks.items():
            self.vocabulary[rank] = token
        self.packed = [r.to_bytes(4, "little") for r in range(len(self.vocabulary))]
        self.new: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def _keep(self, text: str, ids: bytes) -> bytes:
        if len(text) <= CACHED_LENGTH:
            if len(self.new) >= self.cached:
                self.old, self.new = self.new, {}
            self.new[text] = ids
        return ids

    def _token(self, token: str) -> bytes:
        ids = self.new.get(token)
        if ids is None:
            ids = self.old.get(token)
            if ids is None:
                ids = b"".join(map(self.packed.__getitem__, merged(token.encode(), self.ranks)))
            self._keep(token, ids)
        return ids

    def _piece(self, piece: str) -> bytes:
        ids = self.old.get(piece)
        if ids is None:
            tokens = self.pattern.findall(piece)
            if len(tokens) == 1:
                return self._token(piece)
            ids = b"".join(map(self._token, tokens))
        return self._keep(piece, ids)

    def encode(self, text: str) -> bytes:
        pieces = PIECE.findall(text)
        known = list(map(self.new.get, pieces))
        if None in known:
            known = [self._piece(p) if ids is None else ids for p, ids in zip(pieces, known)]
        return b"".join(known)

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.vocabulary.__getitem__, np.frombuffer(ids, "<u4").tolist()))


_CODECS: dict[tuple, Codec] = {}
C.WARM["bpe"] = _CODECS.clear


def codec_of(ranks: dict[bytes, int], pattern: str, cached: int) -> Codec:
    """One codec per worker process and vocabulary, so that its cache outlives a task."""
    key = (len(ranks), hash(frozenset(ranks.items())), pattern, cached)
    if key not in _CODECS:
        _CODECS.clear()
        _CODECS[key] = Codec(ranks, pattern, cached)
    return _CODECS[key]


def encoded(docs: DataFrame, ranks: dict[bytes, int], pattern: str, cached: int = CACHED) -> DataFrame:
    """All columns of docs but text, + ids (binary) and decoded (binary).  The vocabulary is broadcast: its size is the tokenizer's."""
    return _coded(docs, ranks, pattern, cached, [("ids", pa.binary(), "binary", lambda ids, back: ids), ("decoded", pa.binary(), "binary", lambda ids, back: back)])


def digests(docs: DataFrame, ranks: dict[bytes, int], pattern: str, cached: int = CACHED) -> DataFrame:
    """All columns of docs but text, + n_tokens, ids_sha256 and decoded_sha256."""
    sha = lambda b: hashlib.sha256(b).hexdigest()
    return _coded(docs, ranks, pattern, cached, [
        ("n_tokens", pa.int64(), "long", lambda ids, back: len(ids) // 4), ("ids_sha256", pa.string(), "string", lambda ids, back: sha(ids)), ("decoded_sha256", pa.string(), "string", lambda ids, back: sha(back))])


def _coded(docs: DataFrame, ranks: dict[bytes, int], pattern: str, cached: int, outputs: list) -> DataFrame:
    names = {name for name, *_ in outputs}
    held = [c for c in docs.columns if c != "text" and c not in names]
    shared = docs.sparkSession.sparkContext.broadcast(ranks)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = codec_of(shared.value, pattern, cached)
        for b in batches:
            texts = b.column("text").to_pylist()
            for s, e in C.chunks(texts, 1 << 22):
                results: list[list] = [[] for _ in outputs]
                for t in texts[s:e]:
                    ids = codec.encode(t or "")
                    back = codec.decode(ids)
                    for r, (*_, of) in zip(results, outputs):
                        r.append(of(ids, back))
                yield pa.RecordBatch.from_arrays([*(b.column(c).slice(s, e - s) for c in held), *(pa.array(r, kind) for r, (_, kind, *_) in zip(results, outputs))], names=[*held, *(n for n, *_ in outputs)])

    ddl = ", ".join([*(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in held), *(f"{n} {kind}" for n, _, kind, _ in outputs)])
    return docs.select(*[f"`{c}`" for c in held], "text").mapInArrow(C.lean(work, "bpe"), ddl)


def public_vocabulary(name: str = "byte_bpe_multi_50k.tiktoken") -> tuple[dict[bytes, int], str]:
    from cliquespark import _tokenizer_assets

    return read_ranks(_tokenizer_assets.path(name)), _tokenizer_assets.PATTERN


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(C.read_table(spark, sf_dir, "documents", "doc_id", "text"), *public_vocabulary())
