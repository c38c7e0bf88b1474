"""Line dedup by a segment-partition edit join.

Two lines are linked when they are at most `edits` insertions, deletions or substitutions of characters apart, and at most
100 - `percent` percent of the shorter one's characters (`percent` 0: `edits` alone decides); of each class of linked lines only the first in
the corpus, by (doc_id, line number), stays.  Two lines within t edits share, at nearly the same place, at least one of the t + 1 segments of
the shorter one.  So every line is indexed under its own segments, by (length, segment number, segment), and probes, for its own length and
each of the t lengths below, only the substrings that can still be such a segment: starts within the window that the edits left and right
of it allow.  Lines too short for t + 1 segments are looked up by what is left of them after up to t deletions.

Index and probe entries are dealt out by key into buckets whose number follows the bytes of the corpus; a task streams its buckets.  Of a
meeting, the parities of the two lines' pairs of neighbouring characters are compared: t edits turn few of them, and lines that only share a
segment differ in about half, so that chance meetings, whose number grows with the square of the corpus, are no candidates.
A segment that more than CROWD lines share compares none of them: its lines, without that segment, are indexed once more among themselves
(ROUNDS times at most; who still shares a segment then goes on as a candidate).  A task that sees a crowd in its own lines passes them by
the segment's bucket, so that no task ever holds a common segment's lines.  Candidates are joined into coarse clusters (as spanning
forests, so a large group costs no more rows than members); inside them, block by block, pairs that are not yet joined by verified links are
compared by sums of random weights of their characters (t edits change such a sum by one of finitely many amounts) and verified by a
bit-parallel edit distance over the band of 2t + 1 diagonals, the pairs of many clusters at once.

Equal lines are one row throughout.

Defined results: a null text stays null and has no lines; blank lines always stay; a document that had other lines and lost them all keeps
its row, with what blank lines it had (`n_kept` tells); rows with equal doc_id and text share their fate; a null doc_id sorts first; lines of
any length are compared whole; an empty table gives no rows; columns other than doc_id and text are carried along untouched.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

EDITS, PERCENT = 2, 80
BLANK = " \t\n\x0b\x0c\r"
KINDS = 16  # classes of characters in the sums
CROWD, ROUNDS = 64, 3  # lines of a segment that are compared at once; how often a larger crowd is told apart by further segments
LOCAL_CROWD = 32  # lines of one segment among a task's entries that make it pass them by


def allowance(size: np.ndarray, edits: int, percent: int) -> np.ndarray:
    """Edits that a link allows whose shorter line has `size` characters."""
    return np.minimum(edits, size * (100 - percent) // 100) if percent else np.full(np.shape(size), edits)


# -- lines of a batch --------------------------------------------------------------------------------------------------

def line_chunks(keys: list, texts: list, most: int = 1 << 19) -> Iterator[tuple[np.ndarray, np.ndarray, list[str]]]:
    """(row key, line number, line) of the lines that are not blank, some `most` characters at a time."""
    own, number, lines, size = [], [], [], 0
    for k, t in zip(keys, texts):
        for n, line in enumerate(t.split("\n") if t else ()):
            if line.strip(BLANK):
                own.append(k)
                number.append(n)
                lines.append(line)
                size += len(line)
                if size >= most:
                    yield np.array(own, np.int64), np.array(number, np.int64), lines
                    own, number, lines, size = [], [], [], 0
    if lines:
        yield np.array(own, np.int64), np.array(number, np.int64), lines


class Entries(NamedTuple):
    """Entries of one kind.  `first` is the key that the line has by the first segment of a line of the same length: two lines with equal first
    keys begin alike, and without that beginning they are as far apart as with it."""

    key: np.ndarray
    line: np.ndarray
    low: np.ndarray  # the segment's place in the line; -1 for what deletions leave
    high: np.ndarray
    own: np.uint64  # OWN in the line's own index, 0 for a probe
    less: int  # how much shorter the lines are whose index it is
    first: np.ndarray


class Lines:
    """Lines as one array of code points, with hashes of any substrings."""

    def __init__(self, lines: list[str]):
        data = np.frombuffer("".join(lines).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        self.size = np.fromiter(map(len, lines), np.int64, len(lines))
        self.start = np.cumsum(self.size) - self.size
        value = (data + np.uint64(1)) * C.ODD
        value ^= value >> np.uint64(29)
        value *= np.uint64(0xBF58476D1CE4E5B9)
        self.values = value
        self.rolling = C.Rolling(value)
        self.kind = (value >> np.uint64(60)).astype(np.int8)

    def ids(self) -> np.ndarray:
        ids = C.mix(self.rolling.of(self.start, self.start + self.size) ^ C.mix(self.size.astype(np.uint64)))
        ids[ids == MARK] = 1
        return ids

    def sums(self, which: np.ndarray) -> np.ndarray:
        total = np.concatenate([[np.uint64(0)], np.cumsum(WEIGHTS[self.kind])])
        return total[self.start[which] + self.size[which]] - total[self.start[which]]

    def parities(self, which: np.ndarray) -> np.ndarray:
        """How often the pairs of neighbouring characters occur, odd or even, by 63 classes of pairs; the last bit is free, as in the sums."""
        pair = (self.values[:-1] ^ (self.values[1:] * C.ODD)) * np.uint64(0x94D049BB133111EB)
        total = np.zeros(len(self.values) + 1, np.uint64)
        np.bitwise_xor.accumulate(np.uint64(1) << np.maximum(pair >> np.uint64(58), np.uint64(1)), out=total[1:-1])
        return total[self.start[which] + np.maximum(self.size[which] - 1, 0)] ^ total[self.start[which]]

    def entries(self, which: np.ndarray, edits: int, percent: int, only: np.ndarray | None = None) -> Iterator[Entries]:
        """All index and probe entries; a probe that equals an index entry is left out.  only: how much shorter each line's other line has to be."""
        size = self.size[which]
        for less in range(edits + 1):
            other = size - less  # length of the lines that this one looks for
            limit = np.where(other > 0, allowance(np.maximum(other, 0), edits, percent), 0)
            for t in range(max(1, less), edits + 1):
                group = np.flatnonzero((limit == t) & (other > t) & (True if only is None else only[which] == less))
                if len(group):
                    yield from self._segments(which[group], size[group], other[group], less, t)
        for k in np.flatnonzero(size <= 2 * edits) if not percent else ():
            yield from self._remains(which[k], edits)

    def _segments(self, which, size, other, less, edits):
        start, parts, first = self.start[which], edits + 1, None
        for part in range(parts):
            low, high = other * part // parts, other * (part + 1) // parts
            key_of = C.mix(other.astype(np.uint64) * np.uint64(64) + np.uint64(part))
            # segments before it leave room for `part` edits, those behind it for edits - part
            for shift in range(-edits, edits + 1):
                if abs(shift) > part or abs(shift - less) > edits - part:
                    continue
                at = low + shift
                fits = (at >= 0) & (at + high - low <= size)
                s, n = at[fits], (high - low)[fits]
                key = C.mix(self.rolling.of(start[fits] + s, start[fits] + s + n) ^ key_of[fits])
                first = key if first is None else first  # part 0 has one start, 0, and fits every line
                yield Entries(key, which[fits], s, s + n, OWN if less == shift == 0 else OWN - OWN, less, first[fits])

    def _remains(self, k: int, edits: int):
        """Keys of all that up to `edits` deletions leave of a line; no segment of it is left over to look up."""
        own = self.values[self.start[k]: self.start[k] + self.size[k]]
        found = {_REMAINS}
        for n in range(max(0, len(own) - edits), len(own) + 1):
            for kept in combinations(range(len(own)), n):
                key = _REMAINS
                for c in own[list(kept)]:
                    key = C.mix((np.atleast_1d(key) ^ c) * C.ODD)[0]
                found.add(key)
        if len(own) > edits:
            found.discard(_REMAINS)
        key = np.array(sorted(found), np.uint64)
        none = np.full(len(key), -1)
        yield Entries(key, np.full(len(key), k), none, none, OWN, 0, key)


_REMAINS = np.uint64(0x5851F42D4C957F2D)
#: Weights of the classes of characters: even, so that the last bit of a sum is free to say whether an entry is of the line's own index.
WEIGHTS = np.random.default_rng(11).integers(1, 1 << 63, KINDS, dtype=np.uint64) << np.uint64(1)
OWN = np.uint64(1)


def sum_changes(edits: int) -> np.ndarray:
    """All amounts by which up to `edits` edits can change a sum of weights, sorted."""
    none = np.zeros(1, np.uint64)
    one = np.concatenate([none, WEIGHTS, none - WEIGHTS, (WEIGHTS[:, None] - WEIGHTS[None, :]).reshape(-1)])
    total = none
    for _ in range(edits):
        total = np.unique((total[:, None] + one[None, :]).reshape(-1))
    return total


def within(differences: np.ndarray, changes: np.ndarray) -> np.ndarray:
    at = np.searchsorted(changes, differences)
    return changes[np.minimum(at, len(changes) - 1)] == differences


def turned(edits: int) -> int:
    """The most parities that `edits` edits can turn: each takes two pairs away at most and brings two."""
    return 4 * edits


def alike(a: np.ndarray, b: np.ndarray, changes: np.ndarray | int) -> np.ndarray:
    """Whether sums (changes: sum_changes) or parities (changes: turned) allow a link."""
    return within(a - b, changes) if isinstance(changes, np.ndarray) else np.bitwise_count(a ^ b) <= changes


# -- candidates --------------------------------------------------------------------------------------------------------

#: Stands for a line in a key's run to say that the key has a crowd elsewhere.
MARK = np.uint64(0)


def crowded(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entries (key, id, parities) split: (those to deal out, those of keys that many of these lines share); each such key leaves a mark to deal."""
    rows = rows[np.argsort(rows[:, 0], kind="stable")]
    heads = np.flatnonzero(np.append(True, rows[1:, 0] != rows[:-1, 0]))
    sizes = np.diff(np.append(heads, len(rows)))
    many = np.repeat(sizes > LOCAL_CROWD, sizes)
    marks = np.zeros((int((sizes > LOCAL_CROWD).sum()), rows.shape[1]), np.uint64)
    marks[:, 0] = rows[heads[sizes > LOCAL_CROWD], 0]
    marks[:, 1] = MARK
    return np.concatenate([rows[~many], marks]), rows[many]


def met(rows: np.ndarray, changes: np.ndarray | int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(root, node) of a forest of line ids that share a key, one of them as its own, and whose sums or parities allow a link; and the rows
    of crowds; rows (key, id, sum or parities, ...)."""
    none = np.zeros(0, np.int64)
    rows = rows[np.lexsort((~rows[:, 2] & OWN, rows[:, 1], rows[:, 0]))]
    if len(rows):
        rows = rows[np.append(True, (rows[1:, :2] != rows[:-1, :2]).any(axis=1))]
    same = rows[1:, 0] == rows[:-1, 0]
    rows = rows[np.append(same, False) | np.append(False, same)] if len(rows) else rows
    if not len(rows):
        return none, none, rows
    key, ids, signs, own = rows[:, 0], rows[:, 1], rows[:, 2] & ~OWN, rows[:, 2] & OWN
    heads = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    sizes = np.diff(np.append(heads, len(rows)))
    crowd = np.repeat((sizes > CROWD) | (ids[heads] == MARK), sizes)
    over = rows[crowd & (ids != MARK)]
    key, ids, signs, own = key[~crowd], ids[~crowd], signs[~crowd], own[~crowd]
    left, right = [ids[:0]], [ids[:0]]
    for shift in range(1, CROWD):
        i = np.flatnonzero(key[:-shift] == key[shift:])
        if not len(i):
            break
        i = i[((own[i] | own[i + shift]) != 0) & alike(signs[i], signs[i + shift], changes)]
        left.append(ids[i])
        right.append(ids[i + shift])
    roots, nodes = C.local_forest(np.concatenate(left).view(np.int64), np.concatenate(right).view(np.int64))
    return roots, nodes, over


# -- verification ------------------------------------------------------------------------------------------------------

#: Fill beyond the ends of a and of b: matches nothing.
END_A, END_B = np.uint32(0xFFFFFFFF), np.uint32(0xFFFFFFFE)


def banded_within(a: np.ndarray, b: np.ndarray, size_a: np.ndarray, size_b: np.ndarray, limit: np.ndarray, edits: int) -> np.ndarray:
    """For each row, whether the edit distance of a[row] and b[row] is at most limit[row], itself at most `edits`.

    a and b are code points, filled up with END_A and END_B.  The band of 2 * edits + 1 diagonals is one word per row of the batch: its bit k
    stands for the diagonal k - edits.  For one character of b after the other, the words of the rises and falls down the band follow from
    the matches by the bit-vector recurrence; the distance is summed along the diagonal on which both lines end.
    """
    rows, span, one = len(a), 2 * edits + 1, np.uint64(1)
    band = np.uint64((1 << span) - 1)
    wide = np.full((a.shape[1] + 2 * edits + b.shape[1], rows), END_A)
    wide[edits: edits + a.shape[1]] = a.T
    down = np.ascontiguousarray(b.T)
    lean_ = size_a - size_b
    ok = np.abs(lean_) <= limit
    diagonal = np.clip(lean_ + edits, 0, span - 1).astype(np.uint64)
    cost = np.abs(lean_)
    first, last = np.maximum(0, -lean_), np.where(ok, size_b, 0)
    # above the first row of the table nothing matches and nothing rises: bits of rows from 1 on start as rises
    rise, fall = np.full(rows, band & ~np.uint64((1 << edits) - 1)), np.zeros(rows, np.uint64)
    for j in range(int(last.max(initial=0))):
        match = np.zeros(rows, np.uint64)
        for k in range(span):
            match |= (wide[j + k] == down[j]).astype(np.uint64) << np.uint64(k)
        level = ((((match & rise) + rise) ^ rise) | match | fall) & band  # no cost along the diagonal
        more = (fall | ~(level | rise)) & band
        less = level & rise
        cost += (j >= first) & (j < last) & ((level >> diagonal) & one == 0)
        rise = (less | ~((level >> one) | more)) & band
        fall = (level >> one) & more
        if j % 64 == 63 and (cost > limit).all():
            break
    return ok & (cost <= limit)


def verified(lines: list[str], left: np.ndarray, right: np.ndarray, edits: int, percent: int) -> np.ndarray:
    """Which of the pairs (left[k], right[k]) of lines are linked, in batches of like length."""
    out = np.zeros(len(left), bool)
    size = np.fromiter(map(len, lines), np.int64, len(lines))
    codes = {k: np.frombuffer(lines[k].encode("utf-32-le", "surrogatepass"), np.uint32) for k in np.unique(np.concatenate([left, right])).tolist()}
    limit = allowance(np.minimum(size[left], size[right]), edits, percent)
    order = np.argsort(size[left], kind="stable")
    low = 0
    while low < len(order):
        width = int(max(size[left[order[low]]], size[right[order[low]]])) + edits
        high = low + max(1, min(4096, (1 << 20) // (width + 64)))
        pick = order[low:high]
        width = int(max(size[left[pick]].max(), size[right[pick]].max()))
        a, b = np.full((len(pick), width), END_A), np.full((len(pick), width), END_B)
        for k, p in enumerate(pick):
            a[k, : size[left[p]]] = codes[left[p]]
            b[k, : size[right[p]]] = codes[right[p]]
        out[pick] = banded_within(a, b, size[left[pick]], size[right[pick]], limit[pick], edits)
        low = high
    return out


# -- the operator --------------------------------------------------------------------------------------------------------

_DEALT = pa.schema([("bucket", pa.int64()), ("blob", pa.binary()), ("kind", pa.int32())])
PLACE, KEYED, PASSED = 0, 1, 2  # kinds of blobs: places of lines, entries to meet, entries of a crowd
EDGE, WAITING = 1, 2  # kinds of rows besides places: candidate links (root, node), crowds (key, id)
NO_ID = -(1 << 63)


def _tagged(batch: pa.RecordBatch, kind: int) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.full(batch.num_rows, kind, np.int32))], schema=_DEALT)


def _out(a, b, line=None, doc_id=None, kind=PLACE) -> pa.RecordBatch:
    zero = np.zeros(len(a), np.int64)
    return pa.RecordBatch.from_arrays([pa.array(zero if x is None else x.view(np.int64)) for x in (a, b, line, doc_id)] + [pa.array(np.full(len(a), kind, np.int32))], names=["a", "b", "line", "doc_id", "kind"])


_OUT = "a long, b long, line long, doc_id long, kind int"


def _keyed(keys: C.Blobs) -> Iterator[pa.RecordBatch]:
    """The entries that keys holds, dealt out; those of crowds are passed on by their line, as (id, key, ...)."""
    if (rows := keys.taken()) is not None:
        some, crowd = crowded(rows)
        yield _tagged(keys.dealt(some), KEYED)
        if len(crowd):
            yield _tagged(keys.dealt(crowd[:, [1, 0, *range(2, crowd.shape[1])]]), PASSED)


def _meetings(dealt: DataFrame, edits: int, width: int = 3) -> DataFrame:
    """Rows _OUT of dealt blobs: places as they are, forest edges between candidates, and crowds; entries are (key, id, parities), in crowds
    with the parent as a fourth."""

    def meet(batches):
        def waiting(key, ids, signs, *parent):
            return _out(key, ids, signs & OWN, *parent, kind=WAITING)

        def bucket(blobs):
            roots, nodes, over = met(np.frombuffer(b"".join(blobs), np.uint64).reshape(-1, width), turned(edits))
            if len(roots):
                yield _out(roots, nodes, kind=EDGE)
            if len(over):
                yield waiting(*over.T)

        held, last = [], None
        with np.errstate(over="ignore"):
            for b in batches:
                for at, kind, blob in zip(b.column("bucket").to_pylist(), b.column("kind").to_pylist(), b.column("blob")):
                    raw = blob.as_py()
                    if kind == PLACE:
                        rows = np.frombuffer(raw, np.uint64).reshape(-1, 4)
                        yield _out(rows[:, 1], rows[:, 0], rows[:, 2], rows[:, 3])
                    elif kind == PASSED:
                        ids, key, *more = np.frombuffer(raw, np.uint64).reshape(-1, width).T
                        yield waiting(key, ids, *more)
                    else:
                        if held and at != last:
                            yield from bucket(held)
                            held = []
                        held.append(raw)
                        last = at
            if held:
                yield from bucket(held)

    return C.deal(dealt).mapInArrow(C.lean(meet), _OUT)


def line_entries(docs: DataFrame, edits: int, percent: int) -> DataFrame:
    """Rows _OUT: the places (id, row_key, line, doc_id) of every line that is not blank, candidates and crowds; one pass over the texts."""
    buckets = C.buckets_for(docs.sparkSession, 2 * C.text_bytes(docs))

    def emit(batches):
        keys, places = C.Blobs(buckets), C.Blobs(buckets)
        seen: set[int] = set()
        with np.errstate(over="ignore"):
            for b in batches:
                doc = dict(zip(b.column("row_key").to_pylist(), b.column("doc_id").to_pylist()))
                for row, number, lines in line_chunks(b.column("row_key").to_pylist(), b.column("text").to_pylist()):
                    at = Lines(lines)
                    ids = at.ids()
                    doc_id = np.fromiter((NO_ID if doc[k] is None else doc[k] for k in row.tolist()), np.int64, len(row))
                    for batch in places.add(row, ids, number, doc_id):
                        yield _tagged(batch, PLACE)
                    first = np.unique(ids, return_index=True)[1]
                    new = first[[i not in seen for i in ids[first].tolist()]]
                    if len(seen) > 100_000:
                        seen.clear()
                    seen.update(ids[new].tolist())
                    signs = at.parities(np.arange(len(lines)))
                    for x in at.entries(new, edits, percent):
                        keys.hold(x.key, ids[x.line], signs[x.line] | x.own)
                        if keys.full:
                            yield from _keyed(keys)
            yield from _keyed(keys)
            for batch in places.flush():
                yield _tagged(batch, PLACE)

    text = docs.select("doc_id", F.col("text"), C.row_key("doc_id", "text").alias("row_key"))
    return _meetings(text.mapInArrow(C.lean(emit), "bucket long, blob binary, kind int"), edits)


# crowds: a table rests(parent, id, rest, less, first) holds what is left of each line once the segment that its crowd, parent, shares is cut
# out; less: how much longer the line is than those whose index the crowd's key is from

_RESTS = "parent long, id long, rest string, less int, first long"


def _under(parent: np.ndarray, key: np.ndarray) -> np.ndarray:
    """Keys of entries of a rest, kept apart by the crowd that the rest belongs to; 0 stands for no crowd, for whole lines."""
    return np.where(parent == 0, key, C.mix(parent ^ C.mix(key)))


def _rests_of(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    """(slice of a batch, its texts as Lines, parents, ids, less or None) of rows of rests."""
    for b in batches:
        texts = b.column("rest").to_pylist()
        for s, e in C.chunks(texts, 1 << 18):
            part = b.slice(s, e - s)
            parent, ids = (np.asarray(part.column(c)).view(np.uint64) for c in ("parent", "id"))
            less = np.asarray(part.column("less")) if (parent != 0).any() else None
            yield part, Lines(texts[s:e]), parent, ids, less


def narrowed(crowds: DataFrame, rests: DataFrame, edits: int, percent: int) -> DataFrame:
    """The rests of the next round: for crowds(key, id, parent), what the line's rest is without the segment that gave it the key.

    A crowd whose lines all begin alike is left out, unless the beginning is what it shares: they meet in the crowd of the beginning.
    """

    def work(batches):
        with np.errstate(over="ignore"):
            for part, at, parent, ids, less in _rests_of(batches):
                want, texts, found = np.asarray(part.column("key")).view(np.uint64), part.column("rest").to_pylist(), {}
                for x in at.entries(np.arange(part.num_rows), edits, percent, less):
                    hit = np.flatnonzero(_under(parent[x.line], x.key) == want[x.line])
                    first = _under(parent[x.line[hit]], x.first[hit])
                    for k, low, high, f in zip(x.line[hit].tolist(), x.low[hit].tolist(), x.high[hit].tolist(), first.tolist()):
                        rest = texts[k] if low < 0 else texts[k][:low] + texts[k][high:]
                        found[k, rest, x.less if less is None else int(less[k])] = f
                which = np.array([k for k, *_ in found], np.int64)
                yield pa.RecordBatch.from_arrays([
                    pa.array(want[which].view(np.int64)), pa.array(ids[which].view(np.int64)), pa.array([r for _, r, _ in found], pa.string()), pa.array([n for *_, n in found], pa.int32()),
                    pa.array(np.array(list(found.values()), np.uint64).view(np.int64))], names=["parent", "id", "rest", "less", "first"])

    rows = crowds.join(rests.drop("first"), ["id", "parent"]).select("key", "parent", "id", "rest", "less")
    out = C.stored(rows.mapInArrow(C.lean(work), _RESTS), "crowd-rests")
    alike = C.stored(out.groupBy("parent").agg(F.min("first").alias("low"), F.max("first").alias("high")).filter("low = high and low <> parent").select("parent"), "crowds-alike")
    return out.join(C.bounded(alike, 8), "parent", "left_anti")


def rest_entries(rests: DataFrame, edits: int) -> DataFrame:
    """Candidates and crowds among the lines of each crowd, by the segments of their rests."""
    buckets = C.buckets_for(rests.sparkSession, 4 * C.text_bytes(rests.withColumnRenamed("rest", "text")) + 32 * rests.count())

    def emit(batches):
        keys = C.Blobs(buckets)
        with np.errstate(over="ignore"):
            for part, at, parent, ids, less in _rests_of(batches):
                signs = at.parities(np.arange(part.num_rows))
                for x in at.entries(np.arange(part.num_rows), edits, 0, less):
                    keys.hold(_under(parent[x.line], x.key), ids[x.line], signs[x.line] | x.own, parent[x.line])
                    if keys.full:
                        yield from _keyed(keys)
            yield from _keyed(keys)

    return _meetings(rests.mapInArrow(C.lean(emit), "bucket long, blob binary, kind int"), edits, 4)


def line_texts(docs: DataFrame, places: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, text) of the lines of ids(id), each from the first of its places."""
    where = places.join(C.bounded(ids, 8), "id", "left_semi").groupBy("id").agg(F.min(F.struct("row_key", "line")).alias("at"))
    where = C.stored(where.select("id", "at.row_key", "at.line"), "line-places")
    rows = docs.select(C.row_key("doc_id", "text").alias("row_key"), "text").join(C.bounded(C.stored(where.select("row_key").distinct(), "line-owners"), 8), "row_key", "left_semi")
    lines = rows.select("row_key", F.posexplode(F.split("text", "\n")).alias("line", "text")).withColumn("line", F.col("line").cast("long"))
    return C.stored(lines.join(C.bounded(where, 24), ["row_key", "line"]).select("id", "text").dropDuplicates(["id"]), "line-texts")


def _crowds(found: DataFrame) -> DataFrame:
    """(key, id, parent) of the crowds of keys that are a segment of a line's own index: what is only probed for is not there."""
    waiting = found.filter(F.col("kind") == WAITING).select(F.col("a").alias("key"), F.col("b").alias("id"), F.col("doc_id").alias("parent"), F.col("line").alias("own"))
    there = C.stored(waiting.filter("own = 1").select("key").distinct(), "crowd-keys")
    return C.stored(waiting.select("key", "id", "parent").distinct().join(C.bounded(there, 8), "key", "left_semi"), "crowds")


def candidates(docs: DataFrame, found: DataFrame, places: DataFrame, edits: int, percent: int) -> DataFrame:
    """Forest edges (a, b) between lines that may be linked: those that met, and those of crowds once further segments told them apart."""
    edges = found.filter(F.col("kind") == EDGE).select("a", "b")
    rests, crowds = None, _crowds(found)
    for turn in range(ROUNDS):
        if not crowds.head(1):
            return edges
        if rests is None:
            texts = line_texts(docs, places, C.stored(crowds.select("id").distinct(), "crowd-lines"))
            rests = texts.select(F.lit(0).cast("long").alias("parent"), "id", F.col("text").alias("rest"), F.lit(0).alias("less"), F.lit(0).cast("long").alias("first"))
        rests = C.stored(narrowed(crowds, rests, edits, 0 if turn else percent), "rests")
        met_ = C.stored(rest_entries(rests, edits), "rest-entries")
        edges = edges.unionByName(met_.filter(F.col("kind") == EDGE).select("a", "b"))
        crowds = _crowds(met_)
    first = C.stored(crowds.groupBy("key").agg(F.min("id").alias("first")), "crowd-heads")
    return edges.unionByName(crowds.join(C.bounded(first, 16), "key").filter("id <> first").select(F.col("first").alias("a"), F.col("id").alias("b")))


#: Pairs that are verified at once.
PAIRS = 4096


def linked_pairs(t: pa.Table, edits: int, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Forest edges (root id, id) of the links inside the groups (cluster, x, y) of block_pairs that t holds one after the other.

    All groups go through at once, row against the next, the one after it, and so on; a pair that found links join already is left out.
    """
    ids, side, x, y, cluster = (np.asarray(t.column(c)) for c in ("id", "side", "x", "y", "cluster"))
    texts, n, changes = t.column("text").to_pylist(), t.num_rows, sum_changes(edits)
    group = np.cumsum(np.append(False, (cluster[1:] != cluster[:-1]) | (x[1:] != x[:-1]) | (y[1:] != y[:-1])))
    size = np.fromiter(map(len, texts), np.int64, n)
    label, roots, nodes = np.arange(n), np.zeros(0, np.int64), np.zeros(0, np.int64)
    with np.errstate(over="ignore"):
        parts = [Lines(texts[s:e]) for s, e in C.chunks(texts, 1 << 18)]
        sums, signs = (np.concatenate([of(p, np.arange(len(p.size))) for p in parts]) for of in (Lines.sums, Lines.parities))
        del parts
        held, waiting, rows, shift = [], 0, np.arange(n), 0
        while len(rows) or waiting:
            shift += 1
            rows = rows[rows + shift < n]
            rows = rows[group[rows] == group[rows + shift]]
            other = rows + shift
            fits = (label[rows] != label[other]) & ((x[rows] == y[rows]) | (side[rows] != side[other])) & (np.abs(size[rows] - size[other]) <= edits)
            fits &= alike(signs[rows], signs[other], turned(edits))
            held.append((rows[fits], other[fits]))
            waiting += int(fits.sum())
            if waiting < PAIRS and len(rows):
                continue
            p, q = (np.concatenate(c) for c in zip(*held))
            fits = alike(sums[p], sums[q], changes)
            p, q = p[fits], q[fits]
            ok = verified(texts, p, q, edits, percent)
            roots, nodes = C.local_forest(np.concatenate([roots, p[ok]]), np.concatenate([nodes, q[ok]]))
            label[nodes] = roots
            held, waiting = [], 0
    return ids[roots], ids[nodes]


def linked_lines(docs: DataFrame, places: DataFrame, edges: DataFrame, edits: int, percent: int) -> DataFrame:
    """(node, root) over the ids of linked lines."""
    coarse = C.components(edges, "line-clusters")
    members = coarse.select(F.col("node").alias("id"), F.col("root").alias("cluster"))
    members = C.stored(members.unionByName(members.select(F.col("cluster").alias("id"), "cluster").distinct()), "line-members")
    lines = line_texts(docs, places, members.select("id")).join(C.bounded(members, 16), "id").withColumn("weight", F.char_length("text").cast("long"))
    judge = lambda t: linked_pairs(t, edits, percent)
    return C.components(C.linked(C.block_pairs(lines.select("id", "cluster", "text", "weight"), 1024, 1 << 22), judge), "lines")


def removals(docs: DataFrame, edits: int = EDITS, percent: int = PERCENT) -> DataFrame:
    """(row_key, drop): the numbers of the lines that go, for every row that loses lines."""
    found = C.stored(line_entries(docs, edits, percent), "line-entries")
    places = found.filter(F.col("kind") == PLACE).select(F.col("a").alias("id"), F.col("b").alias("row_key"), "line", "doc_id")
    joined = linked_lines(docs, places, candidates(docs, found, places, edits, percent), edits, percent)
    named = places.join(joined, places.id == joined.node, "left").select(F.coalesce("root", "id").alias("class"), "row_key", "line", "doc_id")
    first = named.groupBy("class").agg(F.min(F.struct("doc_id", "line", "row_key")).alias("first"), F.count("*").alias("n")).filter("n > 1").select("class", "first")
    # written first: what joins a popular line's class to its first place is then a plain shuffle join, which is split where it is skewed
    again = named.join(C.bounded(C.stored(first, "line-firsts"), 48), "class").filter((F.col("row_key") != F.col("first.row_key")) | (F.col("line") != F.col("first.line")))
    return again.groupBy("row_key").agg(F.sort_array(F.collect_set(F.col("line").cast("int"))).alias("drop"))


def dedup_lines(docs: DataFrame, edits: int = EDITS, percent: int = PERCENT) -> DataFrame:
    """All columns of docs, text without the lines that repeat earlier ones, + n_lines and n_kept (lines that are not blank)."""
    key, gone_ = C.unused(docs, "key"), C.unused(docs, "gone")
    drop = C.stored(removals(docs, edits, percent), "line-removals").select(F.col("row_key").alias(key), F.col("drop").alias(gone_))
    held = [c for c in docs.columns if c not in ("text", "n_lines", "n_kept")]
    full = F.when(F.col("text").isNull(), 0).otherwise(F.size(F.filter(F.split("text", "\n"), lambda line: line.rlike(r"[^\x20\x09-\x0D]")))).cast("long")
    rows = docs.withColumn(key, C.row_key("doc_id", "text")).join(C.bounded(drop, 64), key, "left").select(*held, "text", full.alias("n_lines"), gone_)
    names = [*held, "text", "n_lines", "n_kept"]

    def cut(batches):
        for b in batches:
            texts, gone = b.column("text").to_pylist(), [set(d) for d in b.column(gone_).to_pylist()]
            kept = ["\n".join(line for n, line in enumerate(t.split("\n")) if n not in d) for t, d in zip(texts, gone)]
            n_kept = [n - len(d) for n, d in zip(b.column("n_lines").to_pylist(), gone)]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in held), pa.array(kept, pa.string()), b.column("n_lines"), pa.array(n_kept, pa.int64())], names=names)

    ddl = ", ".join([*(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in held), "text string, n_lines long, n_kept long"])
    whole = rows.filter(F.col(gone_).isNull()).select(*held, "text", "n_lines", F.col("n_lines").alias("n_kept"))
    return whole.unionByName(rows.filter(F.col(gone_).isNotNull()).mapInArrow(C.lean(cut), ddl))


def op1_segment_edit_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_lines(C.read_table(spark, sf_dir, "documents", "doc_id", "text"))
    text = F.coalesce("text", F.lit(""))
    return out.select("doc_id", "n_lines", "n_kept", F.char_length(text).cast("long").alias("kept_chars"), F.sha2(text.cast("binary"), 256).alias("kept_sha256"))
