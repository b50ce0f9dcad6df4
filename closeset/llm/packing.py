"""Best-fit packing of token sequences by a grouping genetic algorithm on islands.

Documents are tokenised once into a small table of pieces. Pieces shorter than a sequence are dealt by a hash
to shards of bounded size; each shard is evolved on several islands, whose elites move along a ring between
epochs. A chromosome is a grouping of pieces into sequences: crossover injects whole well-filled sequences of
one parent into the other, removes the receiver's sequences that repeat a piece, lets displaced pieces take the place
of others where they fill a sequence better, and best-fits the rest. The least filled sequences of all shards then meet
in a last round of the same evolution. Where plain best-fit already meets the bound, there is nothing to evolve;
compare() tells how often that is.
"""

from __future__ import annotations

import random
import sys
from bisect import bisect_right

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closeset.llm.common import materialize, small_batches

CAPACITY = 2048
SHARD = 8192
ISLANDS = 2
#: Least filled sequences of a shard that meet those of other shards in the last round.
WEAK = 3
PIECES = "uid long, doc_id long, piece int, start long, length long, ids_crc32 long"


def byte_alphabet() -> dict[str, int]:
    """Characters by which byte-level vocabularies write bytes: printable ones stand for themselves, others follow 255."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def load_encoder(path: str, added_tokens: bool = False):
    """text -> uint32 ids of a byte-level BPE file of `tokenizers`, as its encode() gives with add_special_tokens=False.

    The string of an added token is its id with added_tokens, else ordinary text. The same merges run in tiktoken,
    which is several times faster; a text that holds such a string, or that the splitter refuses, goes to tokenizers.
    """
    key = f"closeset encoder {added_tokens} {path}"
    if key in sys.modules:
        return sys.modules[key]
    import json

    from closeset import _tokenizer_assets
    import tiktoken

    alphabet = byte_alphabet()
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    special = {t["content"] for t in spec.get("added_tokens", [])}
    ranks = {bytes(alphabet[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
    fast = tiktoken.Encoding("pieces", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    # Added tokens that meet normalised text are found by tokenizers alone, in any text.
    plain = not added_tokens or not any(t.get("normalized") for t in spec.get("added_tokens", []))
    slow = []

    def exact(text: str) -> np.ndarray:
        from tokenizers import Tokenizer

        if not slow:
            slow.append(Tokenizer.from_file(path))
            slow[0].encode_special_tokens = not added_tokens
        return np.array(slow[0].encode(text, add_special_tokens=False).ids, np.uint32)

    def encode(text: str) -> np.ndarray:
        if not plain or (added_tokens and any(t in text for t in special)):
            return exact(text)
        try:
            return fast.encode_to_numpy(text, disallowed_special=())
        except Exception as refused:
            try:
                return exact(text)
            except Exception:
                raise refused from None

    sys.modules[key] = encode
    return encode


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids; only the first may be shorter than the capacity."""
    head = n % capacity
    return ([(0, head)] if head else []) + [(s, capacity) for s in range(head, n, capacity)]


def piece_table(docs: DataFrame, tokenizer: str, capacity: int, added_tokens: bool = False) -> DataFrame:
    """A row for each piece of each document: ids of the text, then one id 0; null text counts as empty."""

    def run(batches):
        import zlib

        encode = load_encoder(tokenizer, added_tokens)
        uid = TaskContext.get().partitionId() << 33
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = np.append(encode(text.as_py() or ""), 0).astype("<u4") if text.is_valid else np.zeros(1, "<u4")
                for p, (start, length) in enumerate(cut(len(ids), capacity)):
                    rows.append((uid, doc_id, p, start, length, zlib.crc32(ids[start : start + length].tobytes())))
                    uid += 1
            cols = list(zip(*rows)) or [[]] * 6
            yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))], names=["uid", "doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, PIECES)


def best_fit(items, size, bins: list[list[int]], capacity: int) -> list[list[int]]:
    """Add items, largest first, each to the fullest bin that has room, else to a new one. Changes bins."""
    by_room: dict[int, list[int]] = {}
    mask = 0
    for b, group in enumerate(bins):
        room = capacity - sum(size[i] for i in group)
        by_room.setdefault(room, []).append(b)
        mask |= 1 << room
    for i in sorted(items, key=lambda i: (-size[i], i)):
        s = size[i]
        fits = mask >> s
        if fits:
            room = s + (fits & -fits).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                mask &= ~(1 << room)
            bins[b].append(i)
        else:
            room, b = capacity, len(bins)
            bins.append([i])
        by_room.setdefault(room - s, []).append(b)
        mask |= 1 << (room - s)
    return bins


def fitness(bins, size, capacity: int) -> tuple[int, float]:
    """Fewer bins first, then the sum of squared fills, which prefers full and empty bins to half-full ones."""
    return -len(bins), sum((sum(size[i] for i in g) / capacity) ** 2 for g in bins)


def crossover(giver, taker, size, capacity: int, rng: random.Random) -> list[list[int]]:
    full = sorted(range(len(giver)), key=lambda b: -sum(size[i] for i in giver[b]))
    chosen = [giver[b] for b in full[: max(1, len(full) // 2)] if rng.random() < 0.7]
    held = {i for g in chosen for i in g}
    kept, loose = [list(g) for g in chosen], []
    for g in taker:
        if held.isdisjoint(g):
            kept.append(list(g))
        else:
            loose += [i for i in g if i not in held]
    return best_fit(loose, size, kept, capacity)


def exchange(bins, loose, size, capacity: int, rng: random.Random, tries: int = 200) -> list[int]:
    """Swap one or two items of a bin for one or two loose ones that fill it better; what is loose then. Changes bins."""
    loose = sorted(loose, key=lambda i: (size[i], i))
    sizes = [size[i] for i in loose]
    for b in rng.sample(range(len(bins)), min(tries, len(bins))) if loose else []:
        group = bins[b]
        room = capacity - sum(size[i] for i in group)
        some = group[:12]
        outs = [(size[i], (i,)) for i in group] + [(size[i] + size[j], (i, j)) for x, i in enumerate(some) for j in some[x + 1 :]]
        gain, leave, enter = 0, (), ()
        for s, out in outs if room else []:
            one = bisect_right(sizes, s + room) - 1
            if one >= 0 and sizes[one] - s > gain:
                gain, leave, enter = sizes[one] - s, out, (one,)
            low, high = 0, len(sizes) - 1
            while low < high and gain < room:
                both = sizes[low] + sizes[high]
                if both > s + room:
                    high -= 1
                    continue
                if both - s > gain:
                    gain, leave, enter = both - s, out, (low, high)
                low += 1
            if gain == room:
                break
        if gain:
            new = [loose[k] for k in enter]
            for k in reversed(enter):
                del loose[k], sizes[k]
            bins[b] = [i for i in group if i not in leave] + new
            for i in leave:
                k = bisect_right(sizes, size[i])
                loose.insert(k, i)
                sizes.insert(k, size[i])
    return loose


def mutate(bins, size, capacity: int, rng: random.Random) -> list[list[int]]:
    """Empty the least filled bin and a few others; their items are exchanged for others, and the rest best-fitted."""
    order = sorted(range(len(bins)), key=lambda b: sum(size[i] for i in bins[b]))
    gone = {order[0], *rng.sample(range(len(bins)), min(len(bins), 1 + len(bins) // 50))}
    kept = [list(g) for b, g in enumerate(bins) if b not in gone]
    return best_fit(exchange(kept, [i for b in gone for i in bins[b]], size, capacity, rng), size, kept, capacity)


def evolve(size: list[int], capacity: int, seed: int, start: list[list[list[int]]], generations: int | None = None, population: int = 4):
    """Elites, best first. Ends at the bound ceil(sum / capacity), below which no packing exists, or after so many
    generations (the fewer items, the more)."""
    rng = random.Random(seed)
    bound = -(-sum(size) // capacity)
    if generations is None:
        generations = max(12, min(200, 60_000 // max(1, len(size))))
    people = [[list(g) for g in p] for p in start]
    people.append(best_fit(range(len(size)), size, [], capacity))
    rank = lambda p: fitness(p, size, capacity)
    while len(people) < population and min(map(len, people)) > bound:
        some = rng.sample(range(len(size)), len(size) // 4)
        taken = set(some)
        first: list[list[int]] = []
        for i in some:
            if first and sum(size[j] for j in first[-1]) + size[i] <= capacity:
                first[-1].append(i)
            else:
                first.append([i])
        people.append(best_fit([i for i in range(len(size)) if i not in taken], size, first, capacity))
    people.sort(key=rank, reverse=True)
    for _ in range(generations):
        if len(people[0]) <= bound or not size:
            break
        giver, taker = rng.sample(people, 2) if len(people) > 1 else (people[0], people[0])
        child = mutate(crossover(giver, taker, size, capacity, rng), size, capacity, rng)
        people = sorted([*people, child], key=rank, reverse=True)[:population]
    return people[:2]


def _as_bins(numbers: np.ndarray) -> list[list[int]]:
    bins: dict[int, list[int]] = {}
    for i, b in enumerate(numbers.tolist()):
        bins.setdefault(b, []).append(i)
    return list(bins.values())


def _numbers(bins, n: int) -> np.ndarray:
    out = np.zeros(n, np.int32)
    for b, g in enumerate(bins):
        out[g] = b
    return out


ELITES = "shard long, island int, place int, n_bins long, bound long, groups binary"


def _epoch(items: DataFrame, elites: DataFrame | None, capacity: int, epoch: int) -> DataFrame:
    """Every island of every shard evolves from its elites and its neighbour's."""

    def run(key, pdf, old=None):
        shard, island = int(key[0]), int(key[1])
        pdf = pdf.sort_values("uid")
        size = pdf["length"].tolist()
        if not size:
            return pd.DataFrame(columns=["shard", "island", "place", "n_bins", "bound", "groups"])
        start = [_as_bins(np.frombuffer(g, np.int32)) for g in old["groups"]] if old is not None else []
        people = evolve(size, capacity, (shard * ISLANDS + island) * 64 + epoch, start)
        bound = -(-sum(size) // capacity)
        return pd.DataFrame([(shard, island, p, len(x), bound, _numbers(x, len(size)).tobytes()) for p, x in enumerate(people)], columns=["shard", "island", "place", "n_bins", "bound", "groups"])

    on = items.withColumn("island", F.explode(F.array(*[F.lit(i) for i in range(ISLANDS)])))
    if elites is None:
        return on.groupBy("shard", "island").applyInPandas(lambda key, pdf: run(key, pdf), ELITES)
    moved = elites.unionByName(elites.where("place = 0").withColumn("island", ((F.col("island") + 1) % ISLANDS).cast("int")))
    return on.groupBy("shard", "island").cogroup(moved.groupBy("shard", "island")).applyInPandas(lambda key, x, old: run(key, x, old), ELITES)


def _placed(items: DataFrame, best: DataFrame, capacity: int) -> DataFrame:
    """uid, shard, bin, place (order in the bin), fill of each item by the best elite of its shard."""

    def run(key, pdf, best):
        pdf = pdf.sort_values("uid")
        if not len(pdf):
            return pd.DataFrame(columns=["uid", "shard", "bin", "offset", "fill", "length"])
        pdf["bin"] = np.frombuffer(best["groups"].iloc[0], np.int32)
        by = pdf.groupby("bin")["length"]
        pdf["offset"], pdf["fill"] = by.cumsum() - pdf["length"], by.transform("sum")
        return pdf[["uid", "shard", "bin", "offset", "fill", "length"]]

    return items.groupBy("shard").cogroup(best.groupBy("shard")).applyInPandas(run, "uid long, shard long, bin int, offset long, fill long, length long")


def deal(items: DataFrame, shard: int = SHARD) -> tuple[DataFrame, int]:
    """items with the number of their shard, and how many shards there are."""
    n_shards = max(1, -(-items.count() // shard))
    return materialize(items.withColumn("shard", F.pmod(F.xxhash64("uid"), F.lit(n_shards))), "items"), n_shards


def compare(items: DataFrame, capacity: int = CAPACITY, shard: int = SHARD) -> DataFrame:
    """shard, n, bound, best_fit, evolved: sequences of each shard by best-fit of falling lengths alone and after an epoch on one island."""

    def run(key, pdf):
        size = pdf.sort_values("uid")["length"].tolist()
        return pd.DataFrame([(int(key[0]), len(size), -(-sum(size) // capacity), len(best_fit(range(len(size)), size, [], capacity)), len(evolve(size, capacity, int(key[0]), [])[0]))], columns=["shard", "n", "bound", "best_fit", "evolved"])

    return deal(items, shard)[0].groupBy("shard").applyInPandas(run, "shard long, n long, bound long, best_fit long, evolved long")


def pack_lengths(items: DataFrame, capacity: int = CAPACITY, epochs: int = 2, shard: int = SHARD) -> DataFrame:
    """items(uid long, length long below capacity) -> uid, shard, bin, offset."""
    dealt, n_shards = deal(items, shard)
    elites = materialize(_epoch(dealt, None, capacity, 0), "elites")
    for epoch in range(1, epochs):
        todo = elites.groupBy("shard").agg(F.min("n_bins").alias("n"), F.max("bound").alias("b")).where("n > b").select("shard")
        again = _epoch(dealt.join(todo, "shard", "left_semi"), elites.join(todo, "shard", "left_semi"), capacity, epoch)
        elites = materialize(elites.unionByName(again), "elites")
    best = elites.groupBy("shard").agg(F.min(F.struct("n_bins", "island", "place", "groups")).alias("x")).select("shard", "x.groups")
    placed = materialize(_placed(dealt, best, capacity), "placed")
    if n_shards == 1:
        return placed.select("uid", "shard", "bin", "offset")
    least = F.slice(F.array_sort(F.collect_set(F.struct("fill", "bin"))), 1, WEAK)  # a shard has at most as many bins as items
    weak_bins = placed.where(F.col("fill") < capacity).groupBy("shard").agg(least.alias("b")).select("shard", F.explode("b.bin").alias("bin"))
    weak_bins = materialize(weak_bins, "weak")
    weak = placed.join(weak_bins, ["shard", "bin"], "left_semi")
    n_pools = max(1, -(-n_shards // 64))  # one bin holds at most `capacity` items

    def repack(key, pdf):
        pdf = pdf.sort_values("uid").reset_index(drop=True)
        size = pdf["length"].tolist()
        old = _as_bins(pdf.groupby(["old", "bin"]).ngroup().to_numpy())
        pdf["bin"] = _numbers(evolve(size, capacity, int(key[0]), [old])[0], len(size))
        pdf["offset"] = pdf.groupby("bin")["length"].cumsum() - pdf["length"]
        return pdf[["uid", "shard", "bin", "offset"]]

    pooled = weak.withColumn("old", F.col("shard")).withColumn("shard", F.lit(n_shards) + F.pmod(F.xxhash64("old"), F.lit(n_pools))).select("uid", "shard", "old", "bin", "length")
    moved = pooled.groupBy("shard").applyInPandas(repack, "uid long, shard long, bin int, offset long")
    rest = placed.join(weak_bins, ["shard", "bin"], "left_anti").select("uid", "shard", "bin", "offset")
    return rest.unionByName(moved)


def pack(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, added_tokens: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of each piece of docs(doc_id, text).

    A null or empty text is one id 0. Rows that repeat a doc_id are packed each; a null doc_id stays null. Ties
    between bins go by number. An empty table gives no rows; other columns are not read. Sequences are gapless
    and hold at most `capacity` ids; a piece of exactly `capacity` ids is a sequence by itself. The string of an added
    token in a text is its id with added_tokens, as the tokenizer's file says, else ordinary text.
    """
    small_batches(docs.sparkSession)
    table = materialize(piece_table(docs, tokenizer, capacity, added_tokens), "pieces")
    placed = pack_lengths(table.where(F.col("length") < capacity).select("uid", "length"), capacity)
    out = table.join(placed, "uid", "left")
    sequence = F.when(F.col("shard").isNull(), -1 - F.col("uid")).otherwise(F.col("shard") * F.lit(1 << 32) + F.col("bin"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", sequence.alias("sequence_id"), F.coalesce("offset", F.lit(0)).cast("long").alias("offset"))
