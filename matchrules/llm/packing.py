"""Best-fit packing by bin completion over the histogram of piece lengths.

Every document becomes token ids plus one closing id; longer ones are cut into full-size pieces after a shorter first
piece. Pieces of one length are interchangeable, so the plan is made on the histogram (at most ``size`` numbers). The first
incumbent fills sequence by sequence around the largest remaining length, each filling used as often as the histogram
allows. If it needs more sequences than the lower bound, bin completion goes back from its last sequence: all undominated
fillings around the largest remaining length are branched on, and a branch ends when its sequences and the bound of what is
left reach the incumbent, until the bound is met or nothing is left to try. Packing is NP-hard, so the search ends after
SEARCH_STEPS at the latest and tells whether its plan is proven least; every piece is placed in any case. Pieces then find
their place by rank within their length; ranks are counted in hashed groups, and the groups in blocks, so no length meets in
one task. The first incumbent is greedy: its fillings are searched with at most 4000 nodes of 24 branches, which bounds its
time; the search that follows knows no such limit but SEARCH_STEPS.

Defined cases: null text is packed as the empty text (its one closing id); repeated rows are packed once each; an empty
table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import math
import zlib
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import staged

SIZE = 2048
SEARCH_STEPS = 200_000
#: Fixed value: the vocabulary's one special token; like its own library, the encoder gives it its id wherever it stands.
SPECIAL = "<|endoftext|>"
PIECE_SCHEMA = "doc_id long, piece int, start long, length long, ids_crc32 long"


def tokenizer_files(name: str = "byte_bpe_50k") -> tuple[str, str]:
    """Places of the vocabulary file and of the same vocabulary as ranks."""
    from matchrules import _tokenizer_assets as public

    return public.path(f"{name}.json"), public.path(f"{name}.tiktoken")


class TextEncoder:
    """Byte-pair ids of whole texts as little-endian 32-bit bytes, from the vocabulary given as ranks.

    Ids are those of the ``tokenizers`` library. The coder that is used first gives the same ids in a sixth of the time, but
    fails on some texts (long runs of white space); those are left to that library itself, read from ``vocabulary_path``."""

    def __init__(self, ranks_path: str, vocabulary_path: str | None = None):
        from matchrules import _tokenizer_assets as public
        import tiktoken

        with open(ranks_path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self._vocabulary_path = vocabulary_path or str(Path(ranks_path).with_suffix(".json"))
        self._plain = None
        self._coder = tiktoken.Encoding("ranks", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={SPECIAL: len(ranks)})

    def encode(self, text: str) -> bytes:
        if not text:
            return b""
        try:
            ids = self._coder.encode_to_numpy(text, allowed_special="all")
        except Exception:  # whatever stops it, the ids are found the plain way
            ids = self.encode_plain(text)
        return ids.astype("<u4", copy=False).tobytes()

    def encode_plain(self, text: str) -> np.ndarray:
        if self._plain is None:
            from tokenizers import Tokenizer

            self._plain = Tokenizer.from_file(self._vocabulary_path)
        return np.array(self._plain.encode(text, add_special_tokens=False).ids, "<u4")


def pieces(docs: DataFrame, ranks_path: str, size: int = SIZE, closing: int = 0, vocabulary_path: str | None = None) -> DataFrame:
    """One row per piece of every document, with the checksum of its ids."""
    end = np.asarray([closing], "<u4").tobytes()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encoder = TextEncoder(ranks_path, vocabulary_path)
        for pdf in batches:
            rows = []
            for doc_id, text in zip(pdf["doc_id"], pdf["text"], strict=True):
                raw = (encoder.encode(text) if isinstance(text, str) else b"") + end
                n = len(raw) // 4
                first = (n - 1) % size + 1
                for k, start in enumerate([0, *range(first, n, size)]):
                    stop = first if k == 0 else start + size
                    rows.append((doc_id, k, start, stop - start, zlib.crc32(raw[4 * start : 4 * stop])))
            yield pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])

    # ids go as text: pandas has no long with nulls
    rows = docs.select(F.col("doc_id").cast("long").cast("string").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInPandas(run, PIECE_SCHEMA.replace("doc_id long", "doc_id string")).withColumn("doc_id", F.col("doc_id").cast("long"))


def best_filling(left: np.ndarray, room: int, nodes: int = 4000) -> list[int]:
    """Lengths that fill ``room`` with least waste from the histogram ``left`` (index = length).

    Depth-first over non-increasing lengths. The incumbent starts as the best-fit filling; a branch is cut when even the
    lengths it may still use can't beat the incumbent's waste; a filling is undominated when its largest lengths can't be
    replaced at equal total, so larger lengths go first and a perfect filling ends the search. ``nodes`` bounds the
    search; the incumbent then stands."""
    avail = np.flatnonzero(left)
    avail = avail[(avail > 0) & (avail <= room)]
    if not len(avail):
        return []
    lengths = avail[::-1]
    counts = left[lengths]
    smallest = int(lengths[-1])

    def best_fit(start: int, space: int, used: dict[int, int]) -> list[int]:
        out = []
        while space >= smallest:
            i = int(np.searchsorted(-lengths, -space))
            while i < len(lengths) and counts[i] - used.get(i, 0) <= 0:
                i += 1
            if i >= len(lengths):
                break
            used[i] = used.get(i, 0) + 1
            out.append(int(lengths[i]))
            space -= int(lengths[i])
        return out

    best = best_fit(0, room, {})
    waste = room - sum(best)
    if waste == 0:
        return best
    seen = 0
    stack: list[tuple[int, int, tuple[int, ...]]] = [(0, room, ())]
    while stack and seen < nodes and waste:
        start, space, taken = stack.pop()
        seen += 1
        exact = int(np.searchsorted(-lengths, -space))
        if exact < len(lengths) and lengths[exact] == space and exact >= start and counts[exact] > taken.count(exact):
            return [int(lengths[i]) for i in taken] + [space]
        if space < waste:
            best, waste = [int(lengths[i]) for i in taken], space
        if space < smallest:
            continue
        tried = 0
        branches = []
        i = max(start, exact)
        while i < len(lengths) and tried < 24:
            if counts[i] > taken.count(i):
                rest = space - int(lengths[i])
                if rest < waste or rest >= smallest:
                    branches.append((i, rest, (*taken, i)))
                    tried += 1
            i += 1
        stack.extend(reversed(branches))
    return best


class _Steps:
    """Steps that the search may still take."""

    def __init__(self, most: int):
        self.left = most

    def spend(self) -> bool:
        self.left -= 1
        return self.left >= 0


def undominated(left: np.ndarray, top: int, size: int, steps: _Steps) -> Iterator[list[int]]:
    """Fillings of a sequence that holds ``top``, the largest of the histogram ``left`` (which still counts it), larger lengths first.

    Left out are fillings to which a piece can still be added, and those in which a larger piece could stand for one or a
    piece of at least their sum for two: what they place, such a filling does at no cost to the rest. ``left`` may change
    between two fillings if it is restored."""

    def spare(length: int, taken: list[int]) -> int:
        return int(left[length]) - taken.count(length)

    def beaten(taken: list[int], waste: int) -> bool:
        free = left[: size + 1].copy()
        for x in taken:
            free[x] -= 1
        if free[1 : waste + 1].any():
            return True
        rest = taken[1:]
        if waste and any(free[x + 1 : x + waste + 1].any() for x in set(rest)):
            return True
        return any(free[x + y : x + y + waste + 1].any() for i, x in enumerate(rest) for y in rest[:i])

    stack = [[top]]
    while stack:
        taken = stack.pop()
        if not steps.spend():
            return
        room = size - sum(taken)
        limit = min(room, taken[-1])
        follow = [int(x) for x in np.flatnonzero(left[: limit + 1]) if x and spare(int(x), taken) > 0]
        if not beaten(taken, room):
            yield taken
        stack.extend([*taken, x] for x in follow)


def complete(plan: list[tuple[list[int], int]], size: int, most: int = SEARCH_STEPS) -> tuple[list[tuple[list[int], int]], bool]:
    """A plan of the same pieces with as few sequences as the search finds, and whether none can have fewer."""
    counts: dict[int, int] = {}
    for filling, times in plan:
        for x in filling:
            counts[x] = counts.get(x, 0) + times
    bound, best = lower_bound(counts, size), sum(times for _, times in plan)
    if best == bound:
        return plan, True
    left = np.zeros(size + 1, np.int64)
    steps = _Steps(most)
    # a level is a sequence: what it holds now and what may be tried next (not made before the search comes back to it)
    levels: list[list] = [[filling, None] for filling, times in plan for _ in range(times)]
    tried: dict[bytes, int] = {}
    while levels and steps.left > 0:
        level = levels[-1]
        if level[0] is not None:
            np.add.at(left, level[0], 1)
            level[0] = None
        if level[1] is None:
            level[1] = undominated(left, int(np.flatnonzero(left)[-1]), size, steps)
        filling = next(level[1], None)
        if filling is None:
            levels.pop()
            continue
        level[0] = filling
        np.subtract.at(left, filling, 1)
        held = np.flatnonzero(left)
        if not len(held):
            if len(levels) < best:
                best, plan = len(levels), _grouped([x for x, _ in levels])
                if best == bound:
                    return plan, True
            continue
        if len(levels) + lower_bound({int(x): int(left[x]) for x in held}, size) >= best:
            continue
        state = hashlib.blake2b(left.tobytes(), digest_size=16).digest()
        if tried.get(state, best) <= len(levels):
            continue  # these pieces were left over before, after no more sequences
        tried[state] = len(levels)
        levels.append([None, None])
    return plan, steps.left > 0


def _grouped(fillings: list[list[int]]) -> list[tuple[list[int], int]]:
    times: dict[tuple[int, ...], int] = {}
    for filling in fillings:
        times[tuple(filling)] = times.get(tuple(filling), 0) + 1
    return [(list(k), n) for k, n in times.items()]


def pack_histogram(counts: dict[int, int], size: int = SIZE) -> list[tuple[list[int], int]]:
    """Fillings and how often each is used; every counted piece is placed exactly once."""
    return complete(first_plan(counts, size), size)[0]


def first_plan(counts: dict[int, int], size: int = SIZE) -> list[tuple[list[int], int]]:
    """The incumbent: a good filling around the largest length, as often as it can be used, and so on; never gone back on."""
    left = np.zeros(size + 1, np.int64)
    for length, n in counts.items():
        left[length] += n
    plan: list[tuple[list[int], int]] = []
    while left.any():
        top = int(np.flatnonzero(left)[-1])
        left[top] -= 1
        filling = [top, *best_filling(left, size - top)]
        left[top] += 1
        lengths, need = np.unique(filling, return_counts=True)
        times = int((left[lengths] // need).min())
        left[lengths] -= need * times
        plan.append((filling, times))
    return plan


def lower_bound(counts: dict[int, int], size: int = SIZE) -> int:
    """No packing uses fewer sequences: the total over ``size``, or the pieces over half, whichever is more."""
    return max(-(-sum(k * n for k, n in counts.items()) // size), sum(n for k, n in counts.items() if 2 * k > size))


def _places(plan: list[tuple[list[int], int]]) -> np.ndarray:
    """Rows (length, first rank, first sequence, uses per sequence, offset), sorted by length and rank."""
    rows, sequence, used = [], 0, {}
    for filling, times in plan:
        offset = 0
        for length, k in sorted(((x, filling.count(x)) for x in set(filling)), reverse=True):
            rows.append((length, used.get(length, 0), sequence, k, offset))
            used[length] = used.get(length, 0) + k * times
            offset += k * length
        sequence += times
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def _before(counted: DataFrame, width: int) -> DataFrame:
    """length, grp, before: how many pieces of the length earlier groups hold.

    Groups are summed in blocks of ``width``, then within them, so that no window sees more than about the square root of the
    number of groups."""
    earlier = lambda column, by: F.coalesce(F.sum(column).over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = counted.withColumn("block", F.floor(F.col("grp") / width))
    blocks = rows.groupBy("length", "block").agg(F.sum("count").alias("held"))
    blocks = blocks.select("length", "block", earlier("held", Window.partitionBy("length").orderBy("block")).alias("block_start"))
    inner = rows.select("length", "grp", "block", earlier("count", Window.partitionBy("length", "block").orderBy("grp")).alias("start"))
    return inner.join(blocks, ["length", "block"]).select("length", "grp", (F.col("block_start") + F.col("start")).alias("before"))


def pack(docs: DataFrame, ranks_path: str | None = None, size: int = SIZE, group_rows: int = 1000) -> DataFrame:
    """PIECE_SCHEMA plus sequence_id and offset for every piece of ``docs``."""
    made = staged(pieces(docs, ranks_path or tokenizer_files()[1], size), "pieces")
    total = made.count()
    groups = total // group_rows + 1
    dealt = made.withColumn("grp", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(groups)).cast("int"))
    counted = dealt.groupBy("length", "grp").count()
    # at most `size` lengths reach the driver; the counts by group stay distributed
    histogram = {int(r["length"]): int(r["n"]) for r in counted.groupBy("length").agg(F.sum("count").alias("n")).collect()}
    places = _places(pack_histogram(histogram, size))
    before = _before(counted, math.isqrt(groups) + 1)
    ranked = dealt.withColumn("rn", F.row_number().over(Window.partitionBy("length", "grp").orderBy("doc_id", "piece", "ids_crc32")) - 1)
    ranked = ranked.join(before, ["length", "grp"]).withColumn("rank", F.col("rn") + F.col("before"))
    wide = 1 << 44
    keys = places[:, 0] * wide + places[:, 1]

    @F.pandas_udf("sequence_id long, offset long")
    def place(length: pd.Series, rank: pd.Series) -> pd.DataFrame:
        n, r = length.to_numpy(np.int64), rank.to_numpy(np.int64)
        row = places[np.searchsorted(keys, n * wide + r, side="right") - 1]
        nth = r - row[:, 1]
        return pd.DataFrame({"sequence_id": row[:, 2] + nth // row[:, 3], "offset": row[:, 4] + nth % row[:, 3] * n})

    kept = ("doc_id", "piece", "start", "length", "ids_crc32")
    return ranked.select(*kept, place("length", "rank").alias("at")).select(*kept, "at.sequence_id", "at.offset")
