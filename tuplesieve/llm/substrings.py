"""Substring deduplication of word windows behind a merged count-min sketch.

Documents are dealt to blocks by a hash. Each block sketches its windows: for each sketch row, its sorted cells
with a mark on those it fills more than once, coded as gaps and cut into segments. Merging a segment over all
blocks overestimates every window's count; the merge answers each block with a bit for each of its cells. A second
pass sends only the windows whose every cell counts twice or more to an exact grouping, which answers in the same
way. A window occurring twice fills each of its cells twice, so none is lost. No task holds more than a block or a
segment, a window common to all documents is one cell of each block, and nothing but the total text size reaches the
driver.

Cells come from fast rolling hashes, whose collisions only let more windows through. The exact grouping reads the
words themselves: windows are equal if the BLAKE2b digests of their words, joined by one space, are equal (128 bits
of a cryptographic hash, so words can't be made to collide).

Defined cases: a null text has no words; texts shorter than a window keep all words; repeated rows are documents
of their own, so their windows repeat; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW, DEPTH = 35, 2
CHUNK_BYTES = 1 << 21
BYTE_BASE, WORD_BASE = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD1342543DE82EF95)
ROW_FACTORS = (np.uint64(1), np.uint64(0xC2B2AE3D27D4EB4F))
DIGEST = np.dtype([("high", "<u8"), ("low", "<u8")])


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _Powers:
    """Powers of an odd base modulo 2**64 and of its inverse, grown on demand."""

    def __init__(self, base: np.uint64):
        self.base, self.inverse = base, np.uint64(pow(int(base), -1, 1 << 64))
        self.up = self.down = np.ones(1, np.uint64)

    def to(self, n: int):
        if len(self.up) < n:
            self.up, self.down = (np.multiply.accumulate(np.concatenate([[np.uint64(1)], np.full(n - 1, b, np.uint64)])) for b in (self.base, self.inverse))
        return self.up[:n], self.down[:n]


_powers = {b: _Powers(b) for b in (BYTE_BASE, WORD_BASE)}


def _sums(values: np.ndarray, base: np.uint64) -> tuple[np.ndarray, np.ndarray]:
    """Prefix sums of values times powers, and inverse powers: a stretch's polynomial is position-free."""
    up, down = _powers[base].to(len(values) + 1)
    return np.concatenate([[np.uint64(0)], np.cumsum(values * up[:-1], dtype=np.uint64)]), down


class Chunk:
    """Words and windows of some texts, whose words come joined by one space. words: words of each text; starts: first
    word of each window (over all texts' words); hashes: its 64-bit rolling hash, equal for equal windows."""

    def __init__(self, texts: list[bytes], window: int):
        self.window, self.joined = window, b" ".join(texts) + b" "
        data = np.frombuffer(self.joined, np.uint8)
        edge = np.flatnonzero(np.diff(np.concatenate([[True], data == 32])))
        self.begin, self.end = edge[::2].astype(np.int32), edge[1::2].astype(np.int32)
        sums, down = _sums(data.astype(np.uint64) + np.uint64(1), BYTE_BASE)
        words = _mix((sums[self.end] - sums[self.begin]) * down[self.begin] + (self.end - self.begin).astype(np.uint64))
        bounds = np.cumsum([len(t) + 1 for t in texts])
        owner = np.searchsorted(bounds, self.begin, side="right")
        self.words = np.bincount(owner, minlength=len(texts))
        n = len(words) - window + 1
        if n <= 0:
            self.starts, self.hashes = np.zeros(0, np.int64), np.zeros(0, np.uint64)
            return
        self.starts = np.flatnonzero(owner[:n] == owner[window - 1 :]).astype(np.int32)
        s, d = _sums(words, WORD_BASE)
        self.hashes = _mix((s[self.starts + window] - s[self.starts]) * d[self.starts])

    def digests(self, chosen: np.ndarray) -> np.ndarray:
        """The digests of the chosen windows' words, as pairs of 64-bit numbers."""
        starts = self.starts[chosen]
        text, make = self.joined, hashlib.blake2b
        spans = zip(self.begin[starts].tolist(), self.end[starts + self.window - 1].tolist())
        return np.frombuffer(b"".join([make(text[a:b], digest_size=16).digest() for a, b in spans]), DIGEST)


def chunks(texts: list[bytes], window: int):
    """(texts with their words, parted by ASCII white space, joined by one space; Chunk) in order, each of about
    CHUNK_BYTES."""
    part: list[bytes] = []
    size = 0
    for t in texts:
        part.append(b" ".join(t.split()))
        size += len(t)
        if size >= CHUNK_BYTES:
            yield part, Chunk(part, window)
            part, size = [], 0
    if part:
        yield part, Chunk(part, window)


def _gaps(sorted_cells: np.ndarray) -> bytes:
    """Sorted distinct numbers as gaps of one, two or four bytes; the largest number of that width adds and goes on."""
    steps = np.diff(sorted_cells, prepend=0).astype(np.int64)
    width = 1 if steps.mean() < 96 else 2 if steps.mean() < 24_000 else 4
    top = (1 << (8 * width)) - 1
    many = steps // top
    out = np.full(int(many.sum()) + len(steps), top, f"<u{width}")
    out[np.cumsum(many + 1) - 1] = steps - many * top
    return bytes([width]) + out.tobytes()


def _ungap(data: bytes) -> np.ndarray:
    width = data[0]
    steps = np.frombuffer(data, f"<u{width}", offset=1)
    return np.cumsum(steps, dtype=np.int64)[steps != (1 << (8 * width)) - 1]


def _bits(flags: np.ndarray) -> bytes:
    return np.packbits(flags).tobytes()


def _unbits(data: bytes, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, np.uint8), count=n).astype(bool)


class Sketch:
    """The shape of the sketch: 2**width cells in each row, in segments of 2**segment cells."""

    def __init__(self, width: int, segment: int):
        self.width, self.segment = width, segment
        self.segments = 1 << (width - segment)

    def cells(self, hashes: np.ndarray, row: int) -> np.ndarray:
        return ((hashes * ROW_FACTORS[row]) >> np.uint64(64 - self.width)).astype(np.int64)

    def cuts(self, sorted_cells: np.ndarray) -> np.ndarray:
        return np.searchsorted(sorted_cells, np.arange(self.segments + 1, dtype=np.int64) << self.segment)


def _texts(table: pa.Table) -> list[bytes]:
    return [b"" if t is None else t for t in table.column("text").cast(pa.binary()).to_pylist()]


MESSAGE = "part int, block int, data binary, twice binary"


def _message(rows) -> pa.Table:
    kinds = [pa.int32(), pa.int32(), pa.binary(), pa.binary()]
    return pa.table([pa.array(list(c), k) for c, k in zip(zip(*rows) if rows else [()] * 4, kinds)], ["part", "block", "data", "twice"])


def _joined(parts: list[np.ndarray], kind) -> np.ndarray:
    return np.concatenate(parts) if parts else np.zeros(0, kind)


def _sketch_block(sketch: Sketch, window: int):
    def run(table: pa.Table) -> pa.Table:
        block, rows = table.column("block")[0].as_py(), []
        hashes = _joined([c.hashes for _, c in chunks(_texts(table), window)], np.uint64)
        for row in range(DEPTH):
            cells, counts = np.unique(sketch.cells(hashes, row), return_counts=True)
            cut = sketch.cuts(cells)
            for s in np.flatnonzero(cut[1:] > cut[:-1]).tolist():
                part = slice(cut[s], cut[s + 1])
                rows.append((row * sketch.segments + s, block, _gaps(cells[part] - (s << sketch.segment)), _bits(counts[part] > 1)))
        return _message(rows)

    return run


ANSWER = "block int, kind int, part int, bits binary"


def _answer(rows) -> pa.Table:
    kinds = [pa.int32(), pa.int32(), pa.int32(), pa.binary()]
    return pa.table([pa.array(list(c), k) for c, k in zip(zip(*rows) if rows else [()] * 4, kinds)], ["block", "kind", "part", "bits"])


def _merge_segment(sketch: Sketch):
    """Two bits for each cell, seen and seen again: a segment of 2**28 cells takes 64 MB."""

    def run(table: pa.Table) -> pa.Table:
        once, again = np.zeros((2, max(1, 1 << sketch.segment >> 3)), np.uint8)
        blocks, data, twice = (table.column(c).to_pylist() for c in ("block", "data", "twice"))
        for d, t in zip(data, twice):
            cells = _ungap(d)
            mark = np.uint8(1) << (cells & 7).astype(np.uint8)
            # A block's cells are sorted and distinct; those of one byte are marked together.
            at = np.flatnonzero(np.diff(cells >> 3, prepend=-1))
            place, new = cells[at] >> 3, np.bitwise_or.reduceat(mark, at)
            own = np.bitwise_or.reduceat(mark * _unbits(t, len(cells)), at)
            again[place] |= (once[place] & new) | own
            once[place] |= new
        part = table.column("part")[0].as_py()
        out = []
        for b, d in zip(blocks, data):
            cells = _ungap(d)
            out.append((b, 0, part, _bits(again[cells >> 3] >> (cells & 7).astype(np.uint8) & 1)))
        return _answer(out)

    return run


def _ordered(answers: pa.Table, kind: int) -> dict[int, bytes]:
    return {p: b for k, p, b in zip(answers.column("kind").to_pylist(), answers.column("part").to_pylist(), answers.column("bits").to_pylist()) if k == kind}


def _read_bits(answers: dict[int, bytes], first: int, cut: np.ndarray) -> np.ndarray:
    out = [_unbits(answers[first + s], int(cut[s + 1] - cut[s])) for s in np.flatnonzero(cut[1:] > cut[:-1]).tolist()]
    return np.concatenate(out) if out else np.zeros(0, bool)


def _estimated(sketch: Sketch, hashes: np.ndarray, answers: dict[int, bytes]) -> np.ndarray:
    """Which windows every sketch row counts twice or more."""
    flags = np.ones(len(hashes), bool)
    for row in range(DEPTH):
        cells, inverse = np.unique(sketch.cells(hashes, row), return_inverse=True)
        flags &= _read_bits(answers, row * sketch.segments, sketch.cuts(cells))[inverse]
    return flags


class Candidates:
    """The windows of a block that the sketch lets through: their distinct digests in order, which of them occur twice
    in the block, and each candidate's place among them."""

    def __init__(self, made: list[Chunk], flags: np.ndarray):
        parts, at = [], 0
        for c in made:
            parts.append(c.digests(flags[at : at + len(c.hashes)]))
            at += len(c.hashes)
        digests = _joined(parts, DIGEST)
        order = np.lexsort((digests["low"], digests["high"]))
        d = digests[order]
        new = np.append(True, d[1:] != d[:-1])[: len(d)]
        self.place = np.empty(len(d), np.int64)
        self.place[order] = np.cumsum(new) - 1
        first = np.flatnonzero(new)
        self.distinct, self.twice = d[first], np.diff(np.append(first, len(d))) > 1

    def cuts(self, segments: int) -> np.ndarray:
        """Where each segment's digests start: segments, a power of two, are their highest bits."""
        shift = np.uint64(64 - segments.bit_length() + 1)
        return np.concatenate([[0], np.searchsorted(self.distinct["high"], np.arange(1, segments, dtype=np.uint64) << shift), [len(self.distinct)]]) if segments > 1 else np.array([0, len(self.distinct)])


def _send_candidates(sketch: Sketch, window: int):
    def run(table: pa.Table, answers: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _message([])
        block, rows = table.column("block")[0].as_py(), []
        made = [c for _, c in chunks(_texts(table), window)]
        found = Candidates(made, _estimated(sketch, _joined([c.hashes for c in made], np.uint64), _ordered(answers, 0)))
        cut = found.cuts(sketch.segments)
        for s in np.flatnonzero(cut[1:] > cut[:-1]).tolist():
            part = slice(cut[s], cut[s + 1])
            rows.append((s, block, found.distinct[part].tobytes(), _bits(found.twice[part])))
        return _message(rows)

    return run


def _count_exactly(table: pa.Table) -> pa.Table:
    blocks, data, twice = (table.column(c).to_pylist() for c in ("block", "data", "twice"))
    sizes = [len(d) // DIGEST.itemsize for d in data]
    digests = np.frombuffer(b"".join(data), DIGEST)
    order = np.lexsort((digests["low"], digests["high"]))
    d = digests[order]
    own = np.concatenate([_unbits(t, n) for t, n in zip(twice, sizes)])[order]
    first = np.flatnonzero(np.append(True, d[1:] != d[:-1])[: len(d)])
    size = np.diff(np.append(first, len(d)))
    found = np.empty(len(d), bool)
    found[order] = np.repeat((size > 1) | np.logical_or.reduceat(own, first), size)
    part, at, rows = table.column("part")[0].as_py(), 0, []
    for b, n in zip(blocks, sizes):
        rows.append((b, 1, part, _bits(found[at : at + n])))
        at += n
    return _answer(rows)


def _covered(chunk: Chunk, repeated: np.ndarray, window: int) -> np.ndarray:
    edges = np.zeros(int(chunk.words.sum()) + 1, np.int64)
    starts = chunk.starts[repeated]
    edges[starts] += 1
    np.subtract.at(edges, starts + window, 1)
    return np.cumsum(edges[:-1]) > 0


def _remove(sketch: Sketch, window: int, with_text: bool):
    def run(table: pa.Table, answers: pa.Table) -> pa.Table:
        texts = _texts(table)
        made = list(chunks(texts, window))
        flags = _estimated(sketch, _joined([c.hashes for _, c in made], np.uint64), _ordered(answers, 0))
        found = Candidates([c for _, c in made], flags)
        repeated = np.zeros(len(flags), bool)
        repeated[flags] = _read_bits(_ordered(answers, 1), 0, found.cuts(sketch.segments))[found.place]
        n_words, n_removed, kept, at = [], [], [], 0
        for part, c in made:
            gone = _covered(c, repeated[at : at + len(c.hashes)], window)
            at += len(c.hashes)
            end = np.cumsum(c.words)
            for text, n, b in zip(part, c.words.tolist(), end.tolist()):
                drop = gone[b - n : b]
                n_words.append(n)
                n_removed.append(int(drop.sum()))
                kept.append(text if not n_removed[-1] else b" ".join([w for w, d in zip(text.split(b" "), drop.tolist()) if not d]))
        out = {"doc_id": table.column("doc_id"), "n_words": pa.array(n_words, pa.int64()), "n_removed": pa.array(n_removed, pa.int64())}
        if with_text:
            out["kept"] = pa.array([k.decode("utf-8") for k in kept], pa.string())
        else:
            out["kept_sha256"] = pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())
        return pa.table(out)

    return run


def remove_repeats(docs: DataFrame, window: int = WINDOW, with_text: bool = True) -> DataFrame:
    """One row per row of docs: doc_id, n_words, n_removed, and kept: the words that no repeated window covers,
    joined by one space (with_text=False: their sha256 instead)."""
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, size // min(32 << 20, max(8 << 20, size // 256)))
    # Four cells for each window to be expected at six bytes a word; fewer only let more windows through.
    width = min(44, max(16, (4 * size // 6).bit_length()))
    # Some hundred segments; larger ones first, more of them only beyond 2**36 cells.
    sketch = Sketch(width, min(28, max(14, width - 8)))
    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int"))
    by_block = lambda df: df.groupBy("block")
    merged = by_block(dealt).applyInArrow(_sketch_block(sketch, window), MESSAGE).groupBy("part").applyInArrow(_merge_segment(sketch), ANSWER)
    sent = by_block(dealt).cogroup(by_block(merged)).applyInArrow(_send_candidates(sketch, window), MESSAGE)
    exact = sent.groupBy("part").applyInArrow(_count_exactly, ANSWER)
    schema = "doc_id long, n_words long, n_removed long, " + ("kept string" if with_text else "kept_sha256 string")
    return by_block(dealt).cogroup(by_block(merged.unionByName(exact))).applyInArrow(_remove(sketch, window, with_text), schema)


def digest(docs: DataFrame) -> DataFrame:
    return remove_repeats(docs, with_text=False)


ORACLE = r"""
WITH words AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
places AS (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 33, 1))) AS s FROM words),
hashed AS (SELECT doc_id, s, md5(array_to_string(w[s:s + 34], ' ')) AS h FROM places),
many AS (SELECT h FROM hashed GROUP BY h HAVING count(*) > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(s, s + 35)) AS p FROM hashed JOIN many USING (h)),
lists AS (SELECT doc_id, list(p) AS ps, count(*) AS n FROM gone GROUP BY doc_id),
kept AS (
  SELECT doc_id, w, coalesce(n, 0) AS n,
         CASE WHEN n IS NULL THEN w ELSE list_transform(list_filter(list_zip(w, range(1, len(w) + 1)), lambda z: NOT list_contains(ps, z[2])), lambda z: z[1]) END AS k
  FROM words LEFT JOIN lists USING (doc_id))
SELECT doc_id, len(w)::BIGINT AS n_words, n::BIGINT AS n_removed, sha256(array_to_string(k, ' ')) AS kept_sha256 FROM kept
"""
