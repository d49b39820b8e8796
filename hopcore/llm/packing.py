"""Best-fit packing by a grouping genetic algorithm on islands with elite migration.

Tokens: a text's ids are the ids of its words, numbers and runs of marks, one after the other, for no token of the
vocabulary reaches over their borders; so ids are kept per word. Stretches between ASCII white space that hold
characters outside the plain ones, or a special token, are encoded whole by the tokenizer.

Packing: pieces are dealt by hash into blocks of bounded size. Each block is evolved on ISLANDS islands, each of them a
group of its own with its own population. Crossover injects whole well-filled bins of one parent into another,
removes the doubled pieces and best-fits the displaced ones. After each epoch the elite packing of an island migrates
to the next island of the same block. Bins that end nearly full are final; the pieces of the others form the blocks
of the next tier, so blocks waste no more than the last tier does.

Null or empty text is a document of one token (the end id); repeated rows are packed each; an empty table gives no
rows; other columns are ignored.
"""
import bisect
import functools
import json
import os
import random
import re
import zlib
from array import array

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, lean

CAPACITY = 4096
BLOCK = 2400  # pieces evolved together
ISLANDS = 2
EPOCHS = 2
TIERS = 4
SLACK = 12  # a bin with at most this much room is final
END = 1
KEEP = 400_000  # words whose ids are remembered by a worker
READ = 1 << 20  # characters of text tokenised at once
# characters whose letter, number and case classes are the same in every Unicode version in use
PLAIN = re.compile("[\t-\r -~¡-¬®-įĲ-ɏ‐-‧]+")
PARTS = re.compile("'(?:[stmd]|re|ve|ll)|[a-zªµºß-öø-ÿĀ-ɏ]+|[0-9²³¹¼½¾]|[^\t-\r a-zªµºß-öø-ÿĀ-ɏ0-9²³¹¼½¾]+")


class Words(dict):
    """Ids by word, found when first asked for; forgotten all at once at KEEP words."""

    def __init__(self, model):
        super().__init__()
        self.tokenize = model.tokenize
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # the byte-level alphabet
        hidden = [b for b in range(256) if b not in set(shown)]
        self.alphabet = {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}

    def __missing__(self, w: str) -> bytes:
        if len(self) >= KEEP:
            self.clear()
        raw = w if w.isascii() else "".join(map(self.alphabet.__getitem__, w.encode()))
        self[w] = got = array("I", [t.id for t in self.tokenize(raw)]).tobytes()
        return got


class Ids:
    """Ids of a text, as little-endian unsigned 32-bit numbers."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            self.special = [x["content"] for x in json.load(f)["added_tokens"]]
        self.words = Words(self.tok.model)

    def of(self, text: str | None) -> bytes:
        if not text:
            return b""
        if PLAIN.fullmatch(text) and not any(x in text for x in self.special):
            return b"".join(map(self.words.__getitem__, PARTS.findall(text.lower())))
        return b"".join([self._stretch(x.decode("utf-8", "surrogatepass")) for x in text.encode("utf-8", "surrogatepass").split()])

    def _stretch(self, s: str) -> bytes:
        if PLAIN.fullmatch(s) and not any(x in s for x in self.special):
            return b"".join(map(self.words.__getitem__, PARTS.findall(s.lower())))
        return array("I", self.tok.encode(s, add_special_tokens=False).ids).tobytes()


@functools.lru_cache(maxsize=2)
def ids_of(path: str) -> Ids:
    """One per worker, shared by its tasks."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return Ids(path)


def pieces(docs: DataFrame, tokenizer_path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): whole texts, cut only where longer than a sequence."""
    names = ["doc_id", "piece", "start", "length", "ids_crc32"]

    def run(parts):
        from hopcore import _tokenizer_assets

        ids = ids_of(tokenizer_path or _tokenizer_assets.path("word_bpe_49k.json"))
        end = array("I", [END]).tobytes()
        for p in parts:
            rows, held = [], 0
            for doc, text in zip(p["doc_id"].to_numpy(), p["text"]):
                x = ids.of(text) + end
                for k, a in enumerate(range(0, len(x), 4 * capacity)):
                    y = x[a:a + 4 * capacity]
                    rows.append((doc, k, a // 4, len(y) // 4, zlib.crc32(y)))
                held += len(x)
                if held > READ:
                    yield pd.DataFrame(rows, columns=names)
                    rows, held = [], 0
            yield pd.DataFrame(rows, columns=names)

    return docs.select("doc_id", "text").mapInPandas(lean(run), "doc_id long, piece int, start long, length long, ids_crc32 long")


def best_fit(bins: list[list[int]], items, size: list[int], cap: int) -> list[list[int]]:
    """Puts items, in the order given, each where it leaves least room."""
    room = sorted((cap - sum([size[i] for i in b]), k) for k, b in enumerate(bins))
    for i in items:
        at = bisect.bisect_left(room, (size[i], -1))
        if at < len(room):
            left, k = room.pop(at)
            bins[k].append(i)
        else:
            left, k = cap, len(bins)
            bins.append([i])
        if left > size[i]:
            bisect.insort(room, (left - size[i], k))
    return bins


def worth(bins: list[list[int]], size: list[int], cap: int) -> tuple[int, float]:
    """Fewer bins first, then unevenly filled ones, which leave room to close a bin."""
    return (len(bins), -sum((sum([size[i] for i in b]) / cap) ** 2 for b in bins))


def founders(size: list[int], cap: int, count: int, rng: random.Random) -> list[list[list[int]]]:
    """A first population: best fit of the items in random orders."""
    items = list(range(len(size)))
    return [best_fit([], rng.sample(items, len(items)), size, cap) for _ in range(count)]


def crossover(a: list[list[int]], b: list[list[int]], size: list[int], cap: int, rng: random.Random) -> list[list[int]]:
    """Child of a with whole well-filled bins of b; bins of a that hold any of their items are dissolved."""
    fill = sorted(b, key=lambda x: -sum([size[i] for i in x]))
    gift = fill[: max(1, int(len(fill) * rng.uniform(0.3, 0.7)))]
    have = {i for x in gift for i in x}
    kept, loose = [], []
    for x in a:
        (kept.append(x) if have.isdisjoint(x) else loose.extend([i for i in x if i not in have]))
    kept.sort(key=lambda x: -sum([size[i] for i in x]))
    for x in kept[len(kept) - max(1, len(kept) // 10):]:  # mutation: the emptiest bins are dissolved
        loose.extend(x)
    kept = kept[: len(kept) - max(1, len(kept) // 10)]
    return best_fit([list(x) for x in gift + kept], sorted(loose, key=lambda i: -size[i]), size, cap)


def evolve(size: list[int], population: list, cap: int = CAPACITY, rounds: int = 10, seed: int = 1) -> list:
    """The population after ``rounds`` crossovers, best first; a child replaces the worst."""
    rng = random.Random(seed)
    pop = sorted(((worth(b, size, cap), b) for b in population), key=lambda x: x[0])
    for _ in range(rounds if len(pop) > 1 else 0):
        a, b = rng.sample(range(len(pop)), 2)
        child = crossover(pop[min(a, b)][1], pop[max(a, b)][1], size, cap, rng)
        pop = sorted([*pop, (worth(child, size, cap), child)], key=lambda x: x[0])[: len(pop)]
    return [b for _, b in pop]


def _coded(bins: list[list[int]], n: int) -> list[int]:
    out = [0] * n
    for k, b in enumerate(bins):
        for i in b:
            out[i] = k
    return out


def _bins(code) -> list[list[int]]:
    out: list[list[int]] = [[] for _ in range(int(max(code)) + 1 if len(code) else 0)]
    for i, k in enumerate(code):
        out[k].append(i)
    return out


ISLAND = "block long, island int, size array<int>, code array<int>, bins int"


def _epoch(state: DataFrame, capacity: int, seed: int, first: bool, last: bool) -> DataFrame:
    """state(block, island, size, code, bins): one row per packing, evolved island by island.

    The elite also goes to the next island of its block, except after the last epoch, which leaves elites only."""
    def run(key, g: pd.DataFrame) -> pd.DataFrame:
        block, island = int(key[0]), int(key[1])
        size = [int(x) for x in g["size"].iloc[0]]
        rng = random.Random(f"{seed}:{block}:{island}")
        pop = founders(size, capacity, 4, rng) if first else [_bins([int(x) for x in c]) for c in g["code"]]
        pop = evolve(size, pop, capacity, seed=rng.random())[:4]
        rows = [] if last else [(block, island, size, _coded(b, len(size)), len(b)) for b in pop]
        rows.append((block, island if last else (island + 1) % ISLANDS, size, _coded(pop[0], len(size)), len(pop[0])))
        return pd.DataFrame(rows, columns=["block", "island", "size", "code", "bins"])

    return state.groupBy("block", "island").applyInPandas(run, ISLAND)


def pack(p: DataFrame, capacity: int = CAPACITY, tiers: int = TIERS, epochs: int = EPOCHS) -> DataFrame:
    """Pieces with sequence_id and offset."""
    names = ["doc_id", "piece", "start", "length", "ids_crc32"]
    rest, done = cut(p.select(names)), None
    for tier in range(tiers):
        n = rest.count()
        if not n:
            break
        last = tier == tiers - 1 or n <= BLOCK
        blocks = max(1, -(-n // BLOCK))
        # salted by the row's own values, so copies of one document spread over blocks
        dealt = rest.withColumn("block", F.pmod(F.xxhash64(*names[:3], F.lit(tier)), F.lit(blocks)))
        pos = F.row_number().over(Window.partitionBy("block").orderBy(*names)) - 1
        dealt = cut(dealt.withColumn("pos", pos))
        sizes = dealt.groupBy("block").agg(F.sort_array(F.collect_list(F.struct("pos", F.col("length").cast("int").alias("x")))).alias("s"))
        state = sizes.select("block", F.explode(F.sequence(F.lit(0), F.lit(ISLANDS - 1))).alias("island"), F.col("s.x").alias("size"),
                             F.lit(None).cast("array<int>").alias("code"), F.lit(0).alias("bins"))
        for e in range(epochs):
            state = cut(_epoch(state, capacity, tier * 100 + e, e == 0, e == epochs - 1))
        best = state.groupBy("block").agg(F.min_by("code", F.struct("bins", "island")).alias("code"))
        where = best.select("block", F.posexplode("code").alias("pos", "bin"))
        mine = Window.partitionBy("block", "bin")
        put = (dealt.join(where, ["block", "pos"]).withColumn("fill", F.sum("length").over(mine))
               .withColumn("offset", F.sum("length").over(mine.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)) - F.col("length")))
        put = cut(put.withColumn("sequence_id", F.lit(tier << 56) + F.col("block") * BLOCK * 16 + F.col("bin")))
        full = F.lit(True) if last else F.col("fill") >= capacity - SLACK
        part = put.where(full).select(*names, "sequence_id", F.col("offset").cast("long").alias("offset"))
        done, rest = part if done is None else done.union(part), put.where(~full).select(names)
        if last:
            break
    if done is None:
        return p.select(*names, F.lit(0).cast("long").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return done


def stage_pack(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(pieces(docs))


def op8_genetic_packing(spark, sf_dir):
    from .common import documents
    return pack(pieces(documents(spark, sf_dir)))
