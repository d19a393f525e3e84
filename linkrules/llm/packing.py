"""Best-fit packing by a configuration linear program.

A configuration says how many pieces of each length fill one sequence. The program that covers the histogram of
piece lengths with as few configurations as possible is solved by multiplicative weights: each round prices lengths
by their weights, finds the dearest configurations by knapsacks over the capacity and covers the demand with them,
then raises the weights of what they waste. The prices give a dual bound, so the gap to the best packing is known.
The fractional solution is rounded down, and what remains is packed with whole configurations.

The driver sees the histogram only, which has no more entries than the capacity; pieces find their sequence by their
rank among those of equal length.
"""

from __future__ import annotations

import logging
import os
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from linkrules.llm import textkernel as K
from linkrules.plans.scratch import Scratch

log = logging.getLogger(__name__)
CAPACITY, END = 1024, 2
TOKENIZER = "byte_bpe_50k.json"
_VOCABULARY = 1 << 22
#: Most rows of the broadcast table of ranges; a capacity of 1024 gives some thousands.
RANGES = 1_000_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"

#: Last bytes of the characters beyond ASCII that a byte-level BPE's pattern takes for white space.
_WIDE_SPACES = (b"\xc2\x85", b"\xc2\xa0", b"\xe1\x9a\x80", *(b"\xe2\x80" + bytes([x]) for x in (*range(0x80, 0x8B), 0xA8, 0xA9, 0xAF)), b"\xe2\x81\x9f", b"\xe3\x80\x80")


def tokenizer_path(name: str = TOKENIZER) -> str:
    from linkrules import _tokenizer_assets

    return _tokenizer_assets.path(name)


def chunk_starts(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(starts, plain): where texts can be cut so that the tokens of the chunks are their tokens.

    The pattern of a byte-level BPE joins one space to what follows it, and no token runs from a non-space into a
    space, so a single space between non-spaces is always a border between its pieces. A plain chunk has its only
    white space in front.
    """
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, bool)
    space = (data == 0x20) | ((data >= 0x09) & (data <= 0x0D)) | ((data >= 0x1C) & (data <= 0x1F))
    for wide in _WIDE_SPACES:
        lead = np.flatnonzero(data[: max(0, n - len(wide) + 1)] == wide[0])
        if len(lead):
            hit = lead[np.all([data[lead + k] == wide[k] for k in range(1, len(wide))], axis=0)]
            for k in range(len(wide)):
                space[hit + k] = True
    cut = np.zeros(n, bool)
    if n > 2:
        cut[1:-1] = (data[1:-1] == 0x20) & ~space[:-2] & ~space[2:]
    # a text's last byte is no space between non-spaces, and its first byte always begins a chunk
    last = offsets[1:] - 1
    cut[last[last >= 0]] = False
    begins = offsets[:-1][offsets[:-1] < n]
    cut[begins] = True
    start = np.flatnonzero(cut)
    count = np.add.reduceat(space.astype(np.int32), start)
    return start, (data[start] == 0x20) & (count == 1) & (np.append(start[1:], n) - start > 1)


_known: dict[str, Tokens] = {}


class Tokens:
    """Token ids of many texts; a chunk seen before is looked up by its hash."""

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        size = self.tokenizer.get_vocab_size()
        self.fronts = np.array([(self.tokenizer.id_to_token(k) or "").startswith("\u0120") for k in range(size)])
        self.reset()

    @classmethod
    def of(cls, path: str) -> Tokens:
        """The process's own, kept between tasks."""
        if path not in _known:
            _known[path] = cls(path)
        return _known[path]

    def reset(self) -> None:
        self.keys, self.at, self.count = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.pool = np.zeros(0, np.uint32)

    def encode(self, texts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, data: np.ndarray, start: np.ndarray, end: np.ndarray, keys: np.ndarray, plain: np.ndarray) -> None:
        """Encodes new chunks; plain ones together, as each begins at the only tokens that begin with a space."""
        order = np.argsort(~plain, kind="stable")
        start, end, keys, many = start[order], end[order], keys[order], int(plain.sum())
        raw = data.tobytes()
        chunks = [raw[s:e] for s, e in zip(start.tolist(), end.tolist(), strict=True)]
        joined = self.encode([b"".join(chunks[k : min(k + 4096, many)]).decode() for k in range(0, many, 4096)])
        others = self.encode([c.decode() for c in chunks[many:]])
        flat = [np.array(x, np.uint32) for x in joined]
        first = np.concatenate(flat) if flat else self.pool[:0]
        begins = np.flatnonzero(self.fronts[first])
        if len(begins) != many:
            raise AssertionError("a chunk's border is not a token's")
        count = np.concatenate([np.diff(np.append(begins, len(first))), np.array([len(x) for x in others], np.int64)]).astype(np.int64)
        fresh = np.concatenate([first, *(np.array(x, np.uint32) for x in others)])
        at = len(self.pool) + np.cumsum(count) - count
        self.pool = np.concatenate([self.pool, fresh])
        keys = np.concatenate([self.keys, keys])
        order = np.argsort(keys, kind="stable")
        self.keys, self.at, self.count = keys[order], np.concatenate([self.at, at])[order], np.concatenate([self.count, count])[order]

    def ids(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids of a run of texts, and where each text's ids begin (rows + 1 entries)."""
        start, plain = chunk_starts(data, offsets)
        end = np.append(start[1:], len(data))[: len(start)]
        keys = K._hash_spans(data, start, end)
        if len(self.keys) > _VOCABULARY:
            self.reset()
        unique, first, which = np.unique(keys, return_index=True, return_inverse=True)
        every = unique
        if len(self.keys):
            known = self.keys[np.minimum(np.searchsorted(self.keys, unique), len(self.keys) - 1)] == unique
            unique, first = unique[~known], first[~known]
        if len(first):
            self.learn(data, start[first], end[first], unique, plain[first])
        place = np.searchsorted(self.keys, every)[which] if len(every) else which
        count = self.count[place] if len(place) else np.zeros(0, np.int64)
        total = np.concatenate([[0], np.cumsum(count)])
        flat = self.pool[np.repeat(self.at[place] - total[:-1], count) + np.arange(total[-1])] if len(place) else self.pool[:0]
        return flat, total[np.searchsorted(start, offsets)]


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end: int = END) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: each document's tokens and the end id, cut only where too long."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = Tokens.of(path)
        for batch in batches:
            text = batch.column(1)
            for i, j in K.slices(text, 4 << 20):
                data, offsets = K.utf8(text.slice(i, j - i))
                flat, first = tokens.ids(data, offsets)
                rows, number, starts, lengths, crcs = [], [], [], [], []
                for r in range(j - i):
                    own = np.append(flat[first[r] : first[r + 1]], np.uint32(end)).astype("<u4")
                    n, a, p = len(own), 0, 0
                    while a < n:
                        size = (n % capacity or capacity) if p == 0 else capacity
                        rows.append(i + r)
                        number.append(p)
                        starts.append(a)
                        lengths.append(size)
                        crcs.append(zlib.crc32(own[a : a + size].tobytes()))
                        a, p = a + size, p + 1
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(rows, pa.int64())), pa.array(number, pa.int32()), pa.array(starts, pa.int64()), pa.array(lengths, pa.int64()), pa.array(crcs, pa.int64())],
                    names=["doc_id", "piece", "start", "length", "ids_crc32"],
                )

    return docs.select(F.col("doc_id").cast("long"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).mapInArrow(read, PIECES)


@dataclass
class Plan:
    """Configurations ((length -> count), how many sequences of each) that hold exactly the pieces counted.

    value is the fractional program's, bound its dual's (no packing has fewer sequences); from_program counts the
    sequences that its rounded configurations gave, the others hold what rounding left over. from_rounds says whether a
    round's cover was the best, or the first cover, a best-fit packing, with which the program begins.
    """

    sequences: list[tuple[dict[int, int], int]]
    value: float
    bound: float
    from_program: int
    from_rounds: bool = True

    @property
    def total(self) -> int:
        return sum(n for _, n in self.sequences)


def knapsack(lengths: np.ndarray, prices: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """(worth, last) for every room up to most: the greatest total price that fits, and a length of it (-1: less room)."""
    worth, last = np.zeros(most + 1), np.full(most + 1, -1, np.int64)
    if not len(lengths):
        return worth, last
    reach = np.searchsorted(lengths, np.arange(most + 1), side="right")
    for c in range(int(lengths[0]), most + 1):
        k = reach[c]
        options = worth[c - lengths[:k]] + prices[:k]
        best = int(options.argmax())
        worth[c] = worth[c - 1]
        if options[best] > worth[c] + 1e-12:
            worth[c], last[c] = options[best], best
    return worth, last


def filling(lengths: np.ndarray, last: np.ndarray, room: int) -> dict[int, int]:
    """Index of a length -> count: the knapsack's choice for a room."""
    out: dict[int, int] = {}
    while room > 0:
        k = int(last[room])
        if k < 0:
            room -= 1
            continue
        out[k] = out.get(k, 0) + 1
        room -= int(lengths[k])
    return out


def cover(lengths: np.ndarray, demand: np.ndarray, prices: np.ndarray, capacity: int, whole: bool) -> list[tuple[dict[int, int], float]]:
    """Configurations with amounts that hold exactly the demand; fractional amounts unless whole.

    Each configuration is the dearest that holds the longest length left, by a knapsack over the rest of the capacity,
    and is used until one of its lengths is met. The knapsack is solved again when it names a length that is.
    """
    left = demand.astype(np.int64 if whole else np.float64).copy()
    least = 1 if whole else 1e-9
    out: list[tuple[dict[int, int], float]] = []
    most, last = -1, None
    for seed in range(len(lengths) - 1, -1, -1):
        room = capacity - int(lengths[seed])
        while left[seed] >= least:
            if last is None or room > most:
                most = min(room + 128, capacity)
                open_ = np.flatnonzero((left >= least) & (lengths <= most))
                last = knapsack(lengths[open_], prices[open_], most)[1]
                last = np.where(last >= 0, open_[last], -1) if len(open_) else last
            config = filling(lengths, last, room)
            config[seed] = config.get(seed, 0) + 1
            amount = min(left[k] // c if whole else left[k] / c for k, c in config.items())
            if amount < least:
                if any(left[k] < least for k in config):
                    last = None
                    continue
                config, amount = {k: min(c, int(left[k])) for k, c in config.items()}, 1
            for k, c in config.items():
                left[k] -= amount * c
                if left[k] < least:
                    left[k] = 0
            out.append((config, amount))
    return out


def fractional(lengths: np.ndarray, demand: np.ndarray, capacity: int, rounds: int, step: float, gap: float) -> tuple[list[tuple[dict[int, int], float]], float, float, np.ndarray]:
    """(configurations with amounts that hold the demand, their sum, the dual bound, prices).

    Multiplicative weights: the price of a length begins at its share of the capacity and grows by the mean slack of
    the configurations that hold it, at least `step` for the greatest. Prices divided by the best knapsack's worth are feasible
    for the dual, so demand times prices is a bound; rounds end when the best cover is within `gap` of the best bound or
    three rounds have brought nothing.
    """
    prices = lengths / capacity
    bound, best, value, best_prices, idle = 0.0, [], np.inf, prices, 0
    for _ in range(rounds):
        prices = prices / knapsack(lengths, prices, capacity)[0][capacity]
        below = float(demand @ prices)
        idle = 0 if below > bound * 1.0005 else idle + 1
        bound = max(bound, below)
        found = cover(lengths, demand, prices, capacity, whole=False)
        total = float(sum(n for _, n in found))
        if total < value - 1e-6:
            best, value, best_prices, idle = found, total, prices, 0
        if value <= (1 + gap) * bound or idle == 3:
            break
        slack, held = np.zeros(len(lengths)), np.zeros(len(lengths))
        for config, n in found:
            short = 1 - sum(prices[k] * c for k, c in config.items())
            for k, c in config.items():
                slack[k] += n * c * short
                held[k] += n * c
        mean = slack / np.maximum(held, 1e-12)
        prices = prices * np.exp(mean * max(1.0, step / max(mean.max(), 1e-12)))
    return best, value, bound, best_prices


def best_fit(lengths: np.ndarray, left: np.ndarray, capacity: int) -> list[tuple[dict[int, int], int]]:
    """Packs what is left, longest first, each into the fullest sequence that has room, for equal sequences at once."""
    room: dict[int, dict[bytes, list]] = {capacity: {}}
    spaces = np.zeros(capacity + 1, np.int64)  # open sequences by their room
    for k in range(len(lengths) - 1, -1, -1):
        size, n = int(lengths[k]), int(left[k])
        while n:
            fits = np.flatnonzero(spaces[size:])
            if len(fits):
                r = size + int(fits[0])
                key, (config, have) = next(iter(room[r].items()))
                put = min(n, have)
                each = 1
                room[r][key][1] -= put
                if not room[r][key][1]:
                    del room[r][key]
                spaces[r] -= put
            else:
                each = min(capacity // size, n)
                put = n // each
                config, r = np.zeros(len(lengths), np.int64), capacity
            config = config.copy()
            config[k] += each
            rest = r - each * size
            room.setdefault(rest, {}).setdefault(config.tobytes(), [config, 0])[1] += put
            spaces[rest] += put
            n -= put * each
    return [({int(k): int(config[k]) for k in np.flatnonzero(config)}, have) for held in room.values() for config, have in held.values() if config.any()]


def plan(histogram: dict[int, int], capacity: int = CAPACITY, rounds: int = 10, step: float = 0.03, gap: float = 0.0002) -> Plan:
    """The packing of a histogram (length -> count): the program's amounts rounded down, the rest covered anew.

    What rounding leaves over is covered with whole amounts at the program's prices, or best fit where that takes
    fewer sequences. The program's first columns are a best-fit packing's, which stay the solution where no round's cover
    comes to fewer sequences.
    """
    lengths = np.array(sorted(x for x in histogram if 0 < x < capacity), np.int64)
    full = int(histogram.get(capacity, 0))
    out: list[tuple[dict[int, int], int]] = [({capacity: 1}, full)] if full else []
    if not len(lengths):
        return Plan(out, float(full), float(full), full)
    demand = np.array([histogram[int(x)] for x in lengths], np.int64)
    amounts, value, bound, prices = fractional(lengths, demand, capacity, rounds, step, gap)
    left, made = demand.copy(), []
    for config, amount in amounts:
        n = int(amount + 1e-6)
        if n:
            made.append((config, n))
            for k, c in config.items():
                left[k] -= n * c
    from_program = sum(n for _, n in made)
    rest = cover(lengths, left, prices, capacity, whole=True)
    other = best_fit(lengths, left, capacity)
    if sum(n for _, n in other) < sum(n for _, n in rest):
        rest = other
    first = best_fit(lengths, demand, capacity)
    fewest = sum(n for _, n in first)
    won = sum(n for _, n in [*made, *rest]) <= fewest
    chosen = [*made, *rest] if won else first
    out += [({int(lengths[k]): int(c) for k, c in config.items()}, int(n)) for config, n in chosen]
    done = Plan(out, min(value, float(fewest)) + full, bound + full, (from_program if won else fewest) + full, won)
    log.info("packing: %d sequences, %d of the program (rounds: %s), its value %.2f, dual bound %.2f", done.total, done.from_program, won, done.value, done.bound)
    return done


SLOTS = "of long, bucket long, low long, high long, each long, first_sequence long, place long"


def slots(configurations: list[tuple[dict[int, int], int]]) -> tuple[list[tuple], list[tuple[int, int]]]:
    """(ranges of ranks of each length with the sequences and offsets that they map to, (length, width of a bucket)).

    A length's ranks are cut into as many buckets as it has ranges, and a range stands in each bucket that it meets:
    at most twice the ranges in all, so that a piece meets a few ranges of its bucket instead of all of its length.
    """
    rank: dict[int, int] = {}
    ranges: dict[int, list[tuple]] = {}
    sequence = 0
    for config, n in configurations:
        place = 0
        for length in sorted(config, reverse=True):
            low = rank.get(length, 0)
            rank[length] = low + n * config[length]
            ranges.setdefault(length, []).append((low, rank[length], config[length], sequence, place))
            place += length * config[length]
        sequence += n
    widths = [(length, -(-rank[length] // len(held))) for length, held in ranges.items()]
    table = [(length, b, *r) for length, w in widths for r in ranges[length] for b in range(r[0] // w, (r[1] - 1) // w + 1)]
    return table, widths


def ranked(rows: DataFrame) -> DataFrame:
    """Adds rank, from 0, among the pieces of equal length; a frequent length is ranked in parts."""
    most = rows.groupBy("length").count().agg(F.max("count")).first()[0] or 1
    parts = max(1, most // max(1000, int(4 * most**0.5)))
    dealt = rows.withColumn("part", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(parts)))
    sizes = dealt.groupBy("length", "part").count()
    before = F.coalesce(F.sum("count").over(W.partitionBy("length").orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    starts = sizes.select("length", "part", before.alias("base"))
    own = F.row_number().over(W.partitionBy("length", "part").orderBy("doc_id", "piece", "ids_crc32"))
    return dealt.withColumn("own", own).join(starts, ["length", "part"]).withColumn("rank", F.col("base") + F.col("own") - 1).drop("own", "base", "part")


def pack(
    spark: SparkSession,
    docs: DataFrame,
    path: str | None = None,
    capacity: int = CAPACITY,
    end: int = END,
    rounds: int = 10,
    scratch: Scratch | None = None,
) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset: every piece of every row and its place.

    A null or empty text gives one piece, the end id alone. Repeated rows give repeated pieces, each with a place of
    its own. Null doc_ids stay null. Other columns are not read. An empty table gives no rows.
    """
    scratch = scratch or Scratch(spark, "packing")
    cut = scratch.keep(pieces(docs, path or tokenizer_path(), capacity, end), "pieces")
    histogram = {int(r["length"]): int(r["count"]) for r in cut.groupBy("length").count().collect()}
    ranges, widths = slots(plan(histogram, capacity, rounds).sequences)
    if len(ranges) > RANGES:
        raise RuntimeError(f"more than {RANGES} ranges of pieces: the capacity is too great to broadcast them")
    table = F.broadcast(spark.createDataFrame(ranges, SLOTS))
    buckets = F.broadcast(spark.createDataFrame(widths, "of_width long, width long"))
    full = ranked(cut).join(buckets, F.col("length") == F.col("of_width"))
    placed = full.join(table, (F.col("length") == F.col("of")) & (F.floor(F.col("rank") / F.col("width")) == F.col("bucket")) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high")))
    at = F.col("rank") - F.col("low")
    return placed.select(
        "doc_id", "piece", "start", "length", "ids_crc32",
        (F.col("first_sequence") + F.floor(at / F.col("each"))).cast("long").alias("sequence_id"),
        (F.col("place") + at % F.col("each") * F.col("length")).cast("long").alias("offset"),
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spark, spark.read.parquet(f"{sf_dir}/documents.parquet"))
