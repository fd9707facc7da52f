"""Best-fit packing after a dominance reduction, on the histogram of piece lengths.

Lengths are at most ``capacity``, so a histogram of at most ``capacity`` rows describes any
number of pieces. On the driver the reduction fixes sequences that some optimal packing
holds; best fit in decreasing order packs the rest. Both work on whole counts and give
*patterns* (lengths with multiplicities, and how many sequences have them). Each piece then
finds its place from its rank among the pieces of its length, so pieces never pass an
exchange with their ids and no group of equal lengths meets in one task.

Defined results: null text counts as empty (one end id); repeated rows are packed each;
null doc_id is kept; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import encoder, materialize, tokenizer_path

Pattern = tuple[tuple[tuple[int, int], ...], int]  # ((length, copies), ...), sequences


def reduce_dominated(hist: dict[int, int], capacity: int) -> tuple[list[Pattern], dict[int, int]]:
    """Fix sequences by dominance; returns them and the histogram that is left.

    A sequence F with the longest piece j dominates every other one that holds j if the
    rest of that one can be split into groups, each no longer than another piece of F.
    Tested: j alone when nothing fits beside it; j with the longest fitting partner p when
    only one piece fits beside it, when p fills it exactly, or when p is as long as any
    fitting pair; and j with a pair (p, q) when every fitting pair has its shorter piece
    at most q or its sum at most p (at most two pieces fit).
    """
    left, fixed = {k: v for k, v in hist.items() if v}, []
    lengths = sorted(left)

    def take(parts: tuple[int, ...], n: int) -> None:
        need: dict[int, int] = {}
        for x in parts:
            need[x] = need.get(x, 0) + 1
        fixed.append((tuple(sorted(need.items(), reverse=True)), n))
        for x, k in need.items():
            left[x] -= k * n
            if not left[x]:
                del left[x]
                lengths.pop(bisect_left(lengths, x))

    def smallest(skip: int, n: int) -> list[int]:
        """The n shortest pieces but one of length ``skip``."""
        out: list[int] = []
        for x in lengths:
            out += [x] * min(n - len(out), left[x] - (x == skip))
            if len(out) >= n:
                break
        return out

    def best_pair(room: int, skip: int, above: int) -> tuple[int, int]:
        """Of pairs longer than ``above`` each that fit into room, the longest: (sum, shorter)."""
        lo, hi, best = bisect_left(lengths, above + 1), bisect_left(lengths, room + 1) - 1, (0, 0)
        while lo <= hi:
            x, y = lengths[lo], lengths[hi]
            if x + y > room or y == skip and left[y] < 2:
                hi -= 1
                continue
            if left[x] - (x == skip) >= (2 if x == y else 1):
                best = max(best, (x + y, x))
            lo += 1
        return best

    for big in sorted(left, reverse=True):
        while left.get(big, 0):
            room, small = capacity - big, smallest(big, 3)
            if not small or small[0] > room:
                take((big,), left[big] if not small or big > room or small[0] > room else 1)
                continue
            at = bisect_left(lengths, room + 1) - 1
            if lengths[at] == big and left[big] < 2:
                at -= 1
            partner = lengths[at]
            n = left[big] // 2 if partner == big else min(left[big], left[partner])
            if partner == room or len(small) < 2 or small[0] + small[1] > room:
                take((big, partner), n)
                continue
            if len(small) < 3 or sum(small) > room:
                total, low = best_pair(room, big, 0)
                if partner >= total:
                    take((big, partner), 1)
                    continue
                if total - low == partner and best_pair(room, big, low)[0] <= partner:
                    take((big, partner, low), 1)
                    continue
            break
    return fixed, left


def best_fit(hist: dict[int, int], capacity: int) -> list[Pattern]:
    """Best fit in decreasing order on counts: the fullest sequence with room takes the piece."""
    open_: dict[int, list[list]] = {}
    rooms: list[int] = []

    def put(room: int, slots: tuple[tuple[int, int], ...], n: int) -> None:
        if room not in open_:
            open_[room] = []
            insort(rooms, room)
        open_[room].append([slots, n])

    for length in sorted(hist, reverse=True):
        n = hist[length]
        while n:
            at = bisect_left(rooms, length)
            room = rooms[at] if at < len(rooms) else capacity
            slots, here = open_[room].pop() if at < len(rooms) else ((), n)
            if at < len(rooms) and not open_[room]:
                del open_[room]
                rooms.pop(at)
            each = room // length
            full = min(here, n // each)
            if full:
                put(room - each * length, (*slots, (length, each)), full)
                n, here = n - full * each, here - full
            if here and n and not full:
                put(room - n * length, (*slots, (length, n)), 1)
                n, here = 0, here - 1
            if here and slots:
                put(room, slots, here)
    return [(slots, n) for per in open_.values() for slots, n in per]


def solve(hist: dict[int, int], capacity: int) -> list[Pattern]:
    fixed, rest = reduce_dominated(hist, capacity)
    return fixed + best_fit(rest, capacity)


def places(patterns: list[Pattern]) -> np.ndarray:
    """Rows (length, first rank, copies, first sequence, offset), ascending by length and rank."""
    rank: dict[int, int] = {}
    rows, bin0 = [], 0
    for slots, n in patterns:
        offset = 0
        for length, copies in slots:
            rows.append((length, rank.get(length, 0), copies, bin0, offset))
            rank[length] = rank.get(length, 0) + n * copies
            offset += length * copies
        bin0 += n
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def cut_pieces(docs: DataFrame, tokenizer: str, end_id: int, capacity: int, most: int = 1_000_000) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, part, rank: a row for each piece, written down.

    ``rank`` counts pieces of one length within the task ``part`` that made them.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc, part, met = encoder(tokenizer, True, most), TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64)
        for b in batches:
            rows = []
            for doc, ids in zip(b["doc_id"].astype("object").where(b["doc_id"].notna(), None), enc.encode(b["text"].tolist(), end_id), strict=True):
                view = memoryview(ids).cast("B")
                for k, s in enumerate(range(0, len(ids), capacity)):
                    n = min(capacity, len(ids) - s)
                    rows.append((doc, k, s, n, zlib.crc32(view[4 * s : 4 * (s + n)]), part, met[n]))
                    met[n] += 1
            out = pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32", "part", "rank"])
            yield out.astype({"doc_id": "Int64"})

    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"))
    return materialize(rows.mapInPandas(run, "doc_id long, piece int, start long, length long, ids_crc32 long, part int, rank long"), "pieces")


def pack(docs: DataFrame, tokenizer: str | None = None, end_id: int = 1, capacity: int = 4096, most: int = 1_000_000) -> DataFrame:
    """Pack all documents; a row for each piece with its sequence and offset.

    ``most`` pieces of words are held with their codes in a worker: memory against time.

    The histogram has at most ``capacity`` rows and is all that reaches the driver; the
    places broadcast to tasks are as many as pattern slots, a few times ``capacity``.
    """
    pieces = cut_pieces(docs, tokenizer or tokenizer_path("word_bpe_49k.json"), end_id, capacity, most)
    counts = pieces.groupBy("part", "length").agg(F.count("*").alias("n"))
    hist = {r.length: r.n for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    at = pieces.sparkSession.sparkContext.broadcast(places(solve(hist, capacity)))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = at.value
        key = (rows[:, 0] << 46) + rows[:, 1]
        for b in batches:
            g = (b["rank"] + b["base"]).to_numpy(np.int64)
            k = np.searchsorted(key, (b["length"].to_numpy(np.int64) << 46) + g, "right") - 1
            r, copies = g - rows[k, 1], rows[k, 2]
            b["sequence_id"], b["offset"] = rows[k, 3] + r // copies, rows[k, 4] + r % copies * rows[k, 0]
            yield b.drop(columns=["part", "rank", "base"])

    return pieces.join(bases, ["part", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", "part", "rank", "base").mapInPandas(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
