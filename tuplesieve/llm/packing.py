"""Best-fit packing of token pieces by bin completion.

Only the histogram of piece lengths, at most `room` numbers, reaches the driver. Best-fit decreasing and the fullest
filling around the largest piece left, both on the histogram, give a first plan. Branch and bound over undominated
patterns with multiplicities then works on the whole histogram, pruned by the bins that the waste so far leaves. It
ends after NODES steps of at most WIDTH patterns, listed in full where `steps` of enumeration reach them; none of these
limits depends on the number of bins, and beyond them the plan is the best found, never worse than best-fit decreasing.
The plan is a list of patterns with multiplicities; each piece finds its sequence from its rank among the pieces of
its length.

Defined cases: a null text is an empty text, whose only token is the end mark; every document has a piece;
repeated rows are packed each for itself; an empty table gives no sequences; other columns are ignored.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import os
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tuplesieve.llm.common import checkpointed

ROOM, END = 1024, 2
SPECIAL = "<|endoftext|>"


def default_vocabulary() -> str:
    from tuplesieve import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class ChunkEncoder:
    """Ids of texts as bytes of little-endian unsigned 32-bit numbers.

    The vocabulary's pre-tokens never reach across a single blank between two other characters, so texts are cut
    at their blanks. The chunks of a batch that are new are encoded in one call; the first `most` are remembered.
    Texts in which a blank touches other white space, or with the special token's name, are encoded whole."""

    def __init__(self, vocabulary: str, most: int = 250_000):
        import tiktoken

        ranks_file = vocabulary.removesuffix(".json") + ".tiktoken"
        self.vocabulary, self.fast, self.most, self.known = vocabulary, None, most, {}
        if os.path.exists(ranks_file):
            from tuplesieve import _tokenizer_assets

            with open(ranks_file, "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
            self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
            self.widths = np.zeros(max(ranks.values()) + 1, np.int64)
            for token, k in ranks.items():
                self.widths[k] = len(token)

    @functools.cached_property
    def whole(self):
        """The tokenizer itself: loaded only for texts with the special token's name, or without ranks beside the vocabulary."""
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        return Tokenizer.from_file(self.vocabulary)

    def plain(self, text: str) -> bytes:
        if self.fast is None or SPECIAL in text:
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        return np.array(self.fast.encode_ordinary(text), "<u4").tobytes()

    def learn(self, chunks: list[str]) -> None:
        """Remembers the ids of " chunk" for each of chunks, none of which is empty or touches white space."""
        sizes = np.fromiter((len(c.encode("utf-8")) + 1 for c in chunks), np.int64, len(chunks))
        ids = np.array(self.fast.encode_ordinary(" " + " ".join(chunks)), "<u4")
        ends = np.searchsorted(np.cumsum(self.widths[ids]), np.cumsum(sizes)) + 1
        data, start = ids.tobytes(), 0
        for chunk, end in zip(chunks, (4 * ends).tolist()):
            self.known[chunk] = data[start:end]
            start = end

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        split: list[list[str] | None] = []
        fresh: set[str] = set()
        for text in texts:
            parts = None if self.fast is None or SPECIAL in text or BLANKS.search(text) else text.split(" ")
            split.append(parts)
            if parts:
                fresh.update(parts[1:])
        fresh.difference_update(self.known)
        full = len(self.known) >= self.most
        if fresh:
            self.learn(list(fresh))
        ids = self.known.__getitem__
        out = [self.plain(text) if parts is None else self.plain(parts[0]) + b"".join(map(ids, parts[1:])) for text, parts in zip(texts, split)]
        if full:
            for chunk in fresh:
                del self.known[chunk]
        return out


#: A blank at an end or beside other white space: there pre-tokens may reach across it.
BLANKS = re.compile(r"\s \s?| \s|^ | $")


@functools.lru_cache(maxsize=2)
def encoder(vocabulary: str) -> ChunkEncoder:
    return ChunkEncoder(vocabulary)


def cuts(n: int, room: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n ids: the first takes what does not fill a sequence."""
    if n <= room:
        return [(0, n)]
    head = n % room
    return ([(0, head)] if head else []) + [(k, room) for k in range(head, n, room)]


def pieces(docs: DataFrame, vocabulary: str | None = None, room: int = ROOM, end: int = END, ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 and, if asked for, the ids as array<int>."""
    vocabulary = vocabulary or default_vocabulary()
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * ids
    tail = np.array([end], "<u4").tobytes()

    def run(batches):
        code = encoder(vocabulary)
        for batch in batches:
            out = []
            for at in range(0, batch.num_rows, 256):
                rows = batch.slice(at, 256)
                for doc_id, data in zip(rows.column(0).to_pylist(), code.encode_batch([t or "" for t in rows.column(1).to_pylist()])):
                    data += tail
                    for k, (start, n) in enumerate(cuts(len(data) // 4, room)):
                        part = data[4 * start : 4 * (start + n)]
                        out.append((doc_id, k, start, n, zlib.crc32(part), *([np.frombuffer(part, "<u4").tolist()] if ids else [])))
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: 5 + ids]
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())][: 5 + ids]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in out], kind) for k, kind in enumerate(kinds)], names)
            # The worker goes on to other stages: it gives back what the batch took.
            pa.default_memory_pool().release_unused()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


# --- the plan, on lengths only


def _reach(counts: np.ndarray, top: int, room: int) -> tuple[list[int], list[int]]:
    """The lengths up to top that are left, ascending, and for each the set of sums up to room (as bits of a number)
    that pieces up to that length can have; one set more, of the empty sum, comes first."""
    sizes = (np.flatnonzero(counts[1 : top + 1]) + 1).tolist()
    sets, full = [1], (1 << (room + 1)) - 1
    for x in sizes:
        sets.append(_more(sets[-1], x, int(counts[x]), room) & full)
    return sizes, sets


def _more(sums: int, x: int, n: int, room: int) -> int:
    n, step = min(n, room // x), 1
    while n > 0:
        k = min(step, n)
        sums |= sums << (x * k)
        n -= k
        step *= 2
    return sums


def _read(counts: np.ndarray, sizes: list[int], sets: list[int], at: int, goal: int) -> list[int]:
    """Pieces of the first `at` lengths that sum up to goal, as many of the largest as can be."""
    out: list[int] = []
    while goal:
        x = sizes[at - 1]
        k = min(int(counts[x]), goal // x)
        while not sets[at - 1] >> (goal - k * x) & 1:
            k -= 1
        out += [x] * k
        goal -= k * x
        at -= 1
    return out


def fullest(counts: np.ndarray, room: int) -> list[int]:
    """Lengths, largest first, of a filling of `room` with the largest sum; of several, that with the largest pieces."""
    sizes, sets = _reach(counts, min(room, len(counts) - 1), room)
    return _read(counts, sizes, sets, len(sizes), (sets[-1] & ((1 << (room + 1)) - 1)).bit_length() - 1)


def lower_bound(counts: np.ndarray, room: int) -> int:
    """Bins that any packing needs: by sum, and by pieces of which no two share a bin with smaller ones counted in."""
    sizes = np.arange(room + 1)
    n = np.zeros(room + 1, np.int64)
    n[: len(counts)] = counts[: room + 1]
    number, total = np.concatenate([[0], np.cumsum(n)]), np.concatenate([[0], np.cumsum(n * sizes)])
    k, half = np.arange(0, room // 2 + 1), room // 2 + 1
    large = number[-1] - number[np.minimum(room - k + 1, room + 1)]
    mid, mid_sum = number[room - k + 1] - number[half], total[room - k + 1] - total[half]
    need = total[half] - total[np.maximum(k, 1)] - (mid * room - mid_sum)
    return int(max(-(-int(total[-1]) // room), (large + mid + np.maximum(0, -(-need // room))).max()))


def best_fit(counts: np.ndarray, room: int) -> list[tuple[tuple[int, ...], int]]:
    """Best-fit decreasing on the histogram: bins that are filled alike are one pattern."""
    open_: dict[int, dict[tuple[int, ...], int]] = {}
    for x in np.flatnonzero(counts)[::-1].tolist():
        n = int(counts[x])
        for left in sorted(k for k in open_ if k >= x) + [room]:
            # Pieces fill a bin while they fit: it stays the one with the least room.
            each = left // x
            groups = {(): -(-n // each)} if left == room else dict(open_[left])
            for pattern, bins in groups.items():
                if not n:
                    break
                for k, times in ((each, min(bins, n // each)), (n % each, int(n // each < bins and n % each > 0))):
                    if times:
                        if pattern:
                            open_[left][pattern] -= times
                            if not open_[left][pattern]:
                                del open_[left][pattern]
                        grown, rest = (*pattern, *[x] * k), left - k * x
                        open_.setdefault(rest, {})[grown] = open_.get(rest, {}).get(grown, 0) + times
                        n -= k * times
            if not n:
                break
        open_ = {k: v for k, v in open_.items() if v}
    return [(p, n) for groups in open_.values() for p, n in groups.items()]


def times_of(counts: np.ndarray, pattern) -> int:
    used = np.bincount(pattern, minlength=len(counts))
    return int((counts[used > 0] // used[used > 0]).min())


def fill_first(counts: np.ndarray, room: int) -> list[tuple[tuple[int, ...], int]]:
    """Around the largest piece left always its fullest filling, as often as the counts allow."""
    left, out = counts.copy(), []
    while left.any():
        pattern = undominated(left, room, 1)[0]
        times = times_of(left, pattern)
        left -= np.bincount(pattern, minlength=len(left)) * times
        out.append((pattern, times))
    return out


def undominated(counts: np.ndarray, room: int, most: int, steps: int = 2000) -> list[tuple[int, ...]]:
    """Patterns around the largest piece left, the fullest first, without those that a single swap makes fuller: one
    or two of the other pieces for one larger piece that is left and fits. If there are more maximal fillings than
    `steps` finds, the fullest one for each of the largest `most` second pieces is taken."""
    head = int(np.flatnonzero(counts)[-1])
    free = counts.copy()
    free[head] -= 1
    room -= head
    if most == 1:
        return [(head, *fullest(free, room))]
    sizes, sets = _reach(free, min(room, head), room)
    found: set[tuple[int, ...]] = set()
    taken = [0]

    def grow(at: int, left: int, chosen: tuple[int, ...]) -> None:
        taken[0] += 1
        if taken[0] > steps:
            return
        whole = True
        for k in range(at, -1, -1):
            x = sizes[k]
            if x <= left and free[x] > chosen.count(x):
                whole = False
                grow(k, left - x, (*chosen, x))
        # What fits beside it may be larger than the last piece chosen: that filling is found elsewhere.
        if whole and not any(x <= left and free[x] > chosen.count(x) for x in sizes[at + 1 :]):
            found.add(chosen)

    grow(len(sizes) - 1, room, ())
    if taken[0] > steps:
        found = {tuple(fullest(free, room))}
        for k in range(len(sizes) - 1, max(-1, len(sizes) - 1 - most), -1):
            x = sizes[k]
            free[x] -= 1
            rest = _more(sets[k], x, int(free[x]), room) & ((1 << (room - x + 1)) - 1)
            found.add((x, *_read(free, sizes[: k + 1], [*sets[: k + 1], rest], k + 1, rest.bit_length() - 1)))
            free[x] += 1

    there = np.array(sizes, int)

    def dominated(f: tuple[int, ...]) -> bool:
        slack, distinct = room - sum(f), sorted(set(f))
        spare = np.array([x for x in there.tolist() if free[x] > f.count(x)], int)
        parts = {*distinct, *(f[i] + f[j] for i in range(len(f)) for j in range(i))}
        return any((spare[np.searchsorted(spare, p, "right") :][:1] <= p + slack).any() or (p not in distinct and p in spare) for p in parts)

    kept = [f for f in found if not dominated(f)] or [max(found, key=lambda f: (sum(f), f))]
    return [(head, *f) for f in sorted(kept, key=lambda f: (-sum(f), [-x for x in f]))][:most]


#: Patterns tried for the largest piece left, and steps of the search in all: neither depends on the number of bins.
WIDTH, NODES = 40, 2500


def complete(counts: np.ndarray, room: int, incumbent: list[tuple[tuple[int, ...], int]], nodes: int = NODES, width: int = WIDTH) -> list[tuple[tuple[int, ...], int]]:
    """Bin completion by branch and bound on the whole histogram: a step takes a pattern around the largest piece
    left a number of times, the most the counts allow or a power of two below. Rounds allow more and more deviations
    from the fullest pattern taken most often, anywhere on the way down, and a step is cut if the bins so far and the
    bound of what is left, which counts all waste, reach the incumbent."""
    best, bins, seen, least = incumbent, sum(n for _, n in incumbent), 0, lower_bound(counts, room)
    deviations = 1
    while bins > least and seen < nodes:
        visited: dict[bytes, tuple[int, int]] = {}
        # (counts before the last pattern, bins used, patterns as a linked list, deviations left)
        stack, cut_off = [(counts, 0, None, deviations)], False
        while stack and seen < nodes and bins > least:
            left, used, path, spare = stack.pop()
            if path:
                left = left - np.bincount(path[0], minlength=len(left)) * path[1]
            if not left.any():
                if used < bins:
                    bins, best = used, []
                    while path:
                        best.append(path[:2])
                        path = path[2]
                continue
            if used + lower_bound(left, room) >= bins:
                continue
            state = hashlib.blake2b(left.tobytes(), digest_size=16).digest()
            if state in visited and visited[state][0] <= used and visited[state][1] >= spare:
                continue
            visited[state] = (used, spare)
            seen += 1
            after = []
            for k, pattern in enumerate(undominated(left, room, width if spare else 1)):
                times, j = times_of(left, pattern), 0
                while times:
                    # The order of patterns and of multiplicities is part of the price, so good ones come early.
                    if (price := int(k > 0) * (1 + k // 4) + j) > spare:
                        cut_off = True
                        break
                    after.append((left, used + times, (pattern, times, path), spare - price))
                    times, j = (times // 2 if j else 1 << (times - 1).bit_length() - 1 if times > 1 else 0), j + 1
            if not spare:
                cut_off = True
            stack += reversed(after)
        if not cut_off:
            break
        deviations *= 2
    return best


def solve(histogram: dict[int, int], room: int = ROOM, nodes: int = NODES) -> list[tuple[list[int], int]]:
    """Patterns (lengths, descending) with how often each is used."""
    counts = np.zeros(room + 1, np.int64)
    for size, n in histogram.items():
        counts[size] = n
    incumbent = min(best_fit(counts, room), fill_first(counts, room), key=lambda plan: sum(n for _, n in plan))
    return [(sorted(map(int, p), reverse=True), int(n)) for p, n in complete(counts, room, incumbent, nodes)]


def assign(cut: DataFrame, room: int = ROOM) -> DataFrame:
    """cut (a checkpointed table of pieces) with sequence_id and offset."""
    spark = cut.sparkSession
    histogram = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}
    ranges, base, first = [], {}, 0
    for lengths, times in solve(histogram, room):
        at = 0
        for size in dict.fromkeys(lengths):
            k = lengths.count(size)
            start = base.get(size, 0)
            ranges.append((size, start, start + k * times, k, first, at))
            base[size] = start + k * times
            at += k * size
        first += times
    # Some rows for each length and pattern: bounded by the room, not by the data.
    table = F.broadcast(spark.createDataFrame(ranges, "_size long, _from long, _to long, _k long, _first long, _at long"))
    salts = max(64, sum(histogram.values()) // 1_000_000)
    salted = cut.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)))
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    counts = salted.groupBy("length", "_salt").agg(F.count("*").alias("_n")).withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    inner = F.row_number().over(Window.partitionBy("length", "_salt").orderBy("doc_id", "piece")) - 1
    ranked = salted.withColumn("_r", inner).join(counts, ["length", "_salt"]).withColumn("_rank", F.col("_r") + F.col("_before"))
    placed = ranked.join(table, (F.col("length") == F.col("_size")) & (F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_to")))
    return placed.select(*cut.columns, (F.col("_first") + F.floor((F.col("_rank") - F.col("_from")) / F.col("_k"))).cast("long").alias("sequence_id"), (F.col("_at") + F.col("length") * ((F.col("_rank") - F.col("_from")) % F.col("_k"))).cast("long").alias("offset"))


def pack(docs: DataFrame, vocabulary: str | None = None, room: int = ROOM, end: int = END) -> DataFrame:
    return assign(checkpointed(pieces(docs, vocabulary, room, end)), room)


def sequences(docs: DataFrame, vocabulary: str | None = None, room: int = ROOM, end: int = END) -> DataFrame:
    """The packed sequences themselves: sequence_id, ids array<int>, doc_ids and the places where documents start."""
    packed = assign(checkpointed(pieces(docs, vocabulary, room, end, ids=True)), room)
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("p")).select("sequence_id", F.flatten("p.ids").alias("ids"), F.col("p.doc_id").alias("doc_ids"), F.col("p.offset").alias("offsets"))


def digest(docs: DataFrame) -> DataFrame:
    return pack(docs)
