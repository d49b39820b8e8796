"""Removal of every byte covered by a 100-byte string that also starts earlier, by a hash-compared suffix sort.

Documents are UTF-8 bytes (null: empty); matches never cross documents. Every 100-byte window belongs to one anchor, the
leftmost position in it with the least hash of 32 bytes, so equal windows belong to anchors with equal 32 bytes; windows of
anchors without a namesake are unique and go no further. The others travel as segments: an anchor with all its windows.
Equal segments are joined on their bytes. Different segments of one anchor key are sorted by the suffixes that start at the
anchors, forwards and backwards, in a mergesort: prefix polynomial hashes and binary search give the common extension of
two suffixes, and the extensions of neighbours in the final order are verified on bytes (else another hash base sorts again).
Two windows are equal iff the extensions on both sides reach their ends. Keys with more than CROWD different segments are
not gathered: their windows are grouped on their 100 bytes.

The earlier of two windows has the smaller (doc_id, hash of the text, start); a null doc_id comes first; several texts of
one doc_id come one after the other by their hash, a repeated row is a copy; empty tables give no rows, other columns are ignored.
"""
import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, drop
from .neardup import mix

LEN, GRAM = 100, 32
SPAN = LEN - GRAM + 1  # gram positions in one window
BASES = tuple(mix(np.arange(1, 9, dtype=np.uint64)) | np.uint64(1))
CROWD = 4096  # different segments of one key that a task sorts by itself
BLOCK = 32768  # segments sorted at once
UPPER = np.uint64(0xFFFFFFFF00000000)
LAID = 1 << 17  # bytes of documents laid end to end, one document at least
PIECE = 8 << 20  # bytes of segments handed over at once
NULL_ID = -(1 << 63)  # stands for a null doc_id within


def rolling(b: np.ndarray, length: int, base: np.uint64) -> np.ndarray:
    """Polynomial hashes (mod 2^64) of all substrings of that length, by doubling."""
    n = len(b) - length + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    # mixed bytes: no weak low bits as with a plain power-of-two modulus
    cur, size, power = mix(np.arange(256, dtype=np.uint64) + base)[b], 1, np.array([base])
    out, have, mult = None, 0, np.ones(1, np.uint64)
    left = length
    while left:
        if left & 1:
            out = cur[:] if out is None else out[: len(cur) - have] + mult * cur[have:] if len(cur) > have else out[:0]
            have, mult = have + size, mult * power
        left >>= 1
        if left:
            cur = cur[: len(cur) - size] + power * cur[size:] if len(cur) > size else cur[:0]
            size, power = size * 2, power * power
    return mix(out[:n])


def anchors(b: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of documents laid end to end: gram hash and position of each anchor, first and last start of its windows.

    Hashes are compared in their upper 32 bits, then the leftmost wins: a rule of the window's bytes alone."""
    n = len(b) - LEN + 1
    if n <= 0:
        return np.zeros(0, np.int64), *(np.zeros(0, np.int64),) * 3
    h = rolling(b, GRAM, BASES[0])
    least, w = h & UPPER | np.arange(len(h), dtype=np.uint64), 1
    while w * 2 <= SPAN:
        least, w = np.minimum(least[:-w], least[w:]), w * 2
    own = (np.minimum(least[:n], least[SPAN - w: SPAN - w + n]) & ~UPPER).astype(np.int64)
    cross = np.zeros(len(b) + 1, np.int32)  # starts whose window leaves its document
    begins = np.r_[0, ends[:-1]]
    np.add.at(cross, np.maximum(ends - LEN + 1, begins), 1)
    np.add.at(cross, ends, -1)
    s = np.flatnonzero(np.cumsum(cross)[:n] == 0)
    if not len(s):
        return np.zeros(0, np.int64), s, s, s
    own = own[s]
    head = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
    return h[own[head]].view(np.int64), own[head], s[head], s[np.r_[head[1:] - 1, len(s) - 1]]


def _bytes(t) -> np.ndarray:
    return np.frombuffer((t or "").encode("utf-8", "surrogatepass"), np.uint8)


def extension(h: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Lengths of the common prefixes of rows x and y, by binary search over their prefix hashes."""
    width = h.shape[1] - 1
    k, step = np.zeros(len(x), np.int64), 1 << (width.bit_length() - 1)
    while step:
        t = np.minimum(k + step, width)
        k = np.where(h[x, t] == h[y, t], t, k)
        step >>= 1
    return k


def merge_sort(rows: np.ndarray, h: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Order of the rows within groups (given by start and size at each place), all groups merged level by level."""
    order, width, w = np.arange(len(rows)), rows.shape[1], 1
    while w < size.max():
        p = np.flatnonzero(size > w)
        run, inside = np.divmod(p - start[p], w)
        right, end = run % 2 == 1, start[p] + size[p]
        other = start[p] + np.where(right, run - 1, run + 1) * w
        lo, hi = np.minimum(other, end), np.minimum(other + w, end)
        first, x = lo.copy(), order[p]
        live = np.flatnonzero(lo < hi)
        while len(live):
            mid = (lo[live] + hi[live]) // 2
            mine, its = x[live], order[mid]
            k = extension(h, mine, its)
            at = np.minimum(k, width - 1)
            a, b = rows[its, at], rows[mine, at]
            before = (k < width) & (a < b) | right[live] & ((k == width) | (a == b))
            lo[live] = np.where(before, mid + 1, lo[live])
            hi[live] = np.where(before, hi[live], mid)
            live = live[lo[live] < hi[live]]
        merged = order.copy()
        merged[start[p] + (run // 2) * 2 * w + inside + lo - first] = x
        order, w = merged, w * 2
    return order


def suffix_order(rows: np.ndarray, start: np.ndarray, size: np.ndarray, bases=BASES) -> tuple[np.ndarray, np.ndarray]:
    """Sorted order within groups and common prefix of each row with the one before (-1: first of its group), true on bytes."""
    for base in bases:
        h = np.zeros((len(rows), rows.shape[1] + 1), np.uint64)
        for j in range(rows.shape[1]):
            h[:, j + 1] = h[:, j] * base + mix(rows[:, j] + base)
        order = merge_sort(rows, h, start, size)
        a, b = rows[order[:-1]], rows[order[1:]]
        differ = a != b
        true = np.where(differ.any(axis=1), differ.argmax(axis=1), rows.shape[1])
        at = np.minimum(true, rows.shape[1] - 1)[:, None]
        sorted_ = np.take_along_axis(a, at, 1) <= np.take_along_axis(b, at, 1)
        inner = start[1:] == start[:-1]
        if (sorted_[:, 0] & (extension(h, order[:-1], order[1:]) == true))[inner].all():
            return order, np.r_[-1, np.where(inner, true, -1)]
    raise ArithmeticError("every hash base collided")


def shared_windows(fp: np.ndarray, left: np.ndarray, segs: list, rank: np.ndarray, bases=BASES) -> tuple[np.ndarray, np.ndarray]:
    """Segments ordered by fp -> for each, least and greatest distance from window start to anchor over its windows that an
    earlier segment (by rank) has too; (LEN, -1) if none."""
    n, size = len(fp), np.fromiter(map(len, segs), np.int64, len(segs))
    text = np.frombuffer(b"".join(segs), np.uint8)
    at, right = np.cumsum(size) - size + left, size - left

    def lay(count, most, step):
        j = np.arange(most)
        inside = j < count[:, None]
        out = np.zeros((n, most), np.uint64)  # 0 ends a suffix
        out[inside] = text[((at - (step < 0))[:, None] + step * j)[inside]] + np.uint64(1)
        return out

    head = np.flatnonzero(np.r_[True, fp[1:] != fp[:-1]])
    many = np.diff(np.r_[head, n])
    start, members = np.repeat(head, many), np.repeat(many, many)
    fwd, back = (suffix_order(lay(c, m, s), start, members, bases) for c, m, s in ((right, LEN, 1), (left, SPAN - 1, -1)))
    by_rank = np.argsort(rank)
    low, high = np.full(n, LEN), np.full(n, -1)
    f, b = np.empty(n, np.int64), np.empty(n, np.int64)
    for o in range(SPAN):
        f[fwd[0]], b[back[0]] = np.cumsum(fwd[1] < LEN - o), np.cumsum(back[1] < o)
        have = by_rank[((o <= left) & (LEN - o <= right))[by_rank]]
        later = np.ones(len(have), bool)
        later[np.unique(b[have] * (n + 1) + f[have], return_index=True)[1]] = False
        low[have[later]] = np.minimum(low[have[later]], o)
        high[have[later]] = o
    return low, high


def _settle(parts):
    """Sorted by fp: spans of windows that an earlier segment of the key has too; at most a block and a crowd are held."""
    def solve(p):
        p = p[p["fp"].duplicated(keep=False)].reset_index(drop=True)
        if len(p):
            rank = np.empty(len(p), np.int64)
            rank[np.lexsort((p["pos"], p["cls"], p["id"]))] = np.arange(len(p))
            low, high = shared_windows(p["fp"].to_numpy(), p["left"].to_numpy().astype(np.int64), list(p["seg"]), rank)
            hit, pos = high >= 0, p["pos"].to_numpy()
            yield pd.DataFrame({"id": p["id"][hit], "cls": p["cls"][hit], "s": (pos - high)[hit], "e": (pos - low + LEN)[hit]})

    held, count = [], 0
    for p in parts:
        held.append(p)
        count += len(p)
        if count >= BLOCK:
            p = pd.concat(held, ignore_index=True)
            rest = p["fp"] == p["fp"].iloc[-1]
            yield from solve(p[~rest])
            held, count = [p[rest]], int(rest.sum())
    if held:
        yield from solve(pd.concat(held, ignore_index=True))


def repeated_spans(texts: DataFrame) -> DataFrame:
    """texts(id, cls, text) -> (id, cls, s, e): byte ranges to remove, may overlap."""
    def laid(group):
        ends = np.cumsum([len(b) for _, _, b in group])
        fp, pos, lo, hi = anchors(np.frombuffer(b"".join(b for _, _, b in group), np.uint8), ends)
        at = np.searchsorted(ends, lo, "right")
        begin = np.r_[0, ends[:-1]][at]
        ids, cls = (np.array([g[i] for g in group], np.int64)[at] for i in (0, 1))
        return pd.DataFrame({"fp": fp, "id": ids, "cls": cls, "pos": pos - begin, "lo": lo - begin, "hi": hi - begin})

    def find(parts):
        out, group, held = [], [], 0
        for p in parts:
            for d, c, t in zip(p["id"], p["cls"], p["text"]):
                group.append((d, c, t.encode("utf-8", "surrogatepass")))
                held += len(group[-1][2])
                if held >= LAID:
                    out.append(laid(group))
                    group, held = [], 0
                    if sum(map(len, out)) > 50_000:
                        yield pd.concat(out)
                        out = []
        if group:
            out.append(laid(group))
        if out:
            yield pd.concat(out)

    found = texts.mapInPandas(find, "fp long, id long, cls long, pos int, lo int, hi int")
    again = cut(found.select("fp").groupBy("fp").count().where("count > 1").select("fp"))
    suspects = cut(found.join(again, "fp").groupBy("id", "cls").agg(F.collect_set(F.struct("fp", "pos", "lo", "hi")).alias("a")))

    def segments(parts):
        for p in parts:
            rows, held = [], 0
            for d, c, t, a in zip(p["id"], p["cls"], p["text"], p["a"]):
                b = (t or "").encode("utf-8", "surrogatepass")
                for x in a:
                    rows.append((x["fp"], x["pos"] - x["lo"], b[x["lo"]: x["hi"] + LEN], d, c, x["pos"]))
                    held += x["hi"] - x["lo"] + LEN + 64
                    if held > PIECE:
                        yield pd.DataFrame(rows, columns=["fp", "left", "seg", "id", "cls", "pos"])
                        rows, held = [], 0
            if rows:
                yield pd.DataFrame(rows, columns=["fp", "left", "seg", "id", "cls", "pos"])

    segs = cut(texts.join(suspects, ["id", "cls"]).select("id", "cls", "text", "a").mapInPandas(segments, "fp long, left int, seg binary, id long, cls long, pos int"))
    drop(again)
    drop(suspects)
    key, place = ["fp", "left", "seg"], F.struct("id", "cls", "pos")
    first = cut(segs.groupBy(*key).agg(F.min(place).alias("f"), F.count("*").alias("n")))
    copies = cut(segs.join(first.where("n > 1").select(*key, "f"), key).where(place > F.col("f"))
                 .select("id", "cls", (F.col("pos") - F.col("left")).alias("s"), (F.col("pos") - F.col("left") + F.octet_length("seg")).alias("e")))
    drop(segs)
    crowded = first.groupBy("fp").count().where(F.col("count") > CROWD).select("fp")
    flat = first.select("fp", "left", "seg", "f.id", "f.cls", "f.pos")
    some = cut(flat.join(crowded, "fp", "left_anti").repartition("fp").sortWithinPartitions("fp").mapInPandas(_settle, "id long, cls long, s int, e int"))

    def windows(parts):
        for p in parts:
            for i in range(0, len(p), 1024):
                rows = [(g[k: k + LEN], d, c, x - n + k) for n, g, d, c, x in p.iloc[i: i + 1024][["left", "seg", "id", "cls", "pos"]].itertuples(index=False) for k in range(len(g) - LEN + 1)]
                yield pd.DataFrame(rows, columns=["w", "id", "cls", "s"])

    each = flat.join(crowded, "fp", "left_semi").mapInPandas(windows, "w binary, id long, cls long, s int")
    at = F.struct("id", "cls", "s")
    lead = each.groupBy("w").agg(F.min(at).alias("f"), F.count("*").alias("n")).where("n > 1").select("w", "f")
    rest = cut(each.join(lead, "w").where(at > F.col("f")).select("id", "cls", "s", (F.col("s") + LEN).alias("e")))
    drop(first)
    return copies.union(some).union(rest)


def remove_repeats(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept) with kept the remaining bytes."""
    d = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("id", F.coalesce("doc_id", F.lit(NULL_ID))).withColumn("cls", F.xxhash64("text"))
    spans = repeated_spans(d.select("id", "cls", "text").where(F.octet_length("text") >= LEN))
    spans = spans.groupBy("id", "cls").agg(F.sort_array(F.collect_set(F.struct("s", "e"))).alias("r"))
    nth = F.row_number().over(Window.partitionBy("id", "cls").orderBy(F.lit(0)))  # repeated rows only
    mine = d.join(spans, ["id", "cls"], "left").withColumn("k", nth)

    def erase(parts):
        for p in parts:
            rows = []
            for doc, t, r, k in zip(p["id"], p["text"], p["r"], p["k"]):
                b = _bytes(t)
                gone = np.zeros(len(b) + 1, np.int64)
                if len(b) >= LEN and k > 1:
                    gone[0] = 1  # a row given before
                elif r is not None and len(r):
                    for x in r:
                        gone[x["s"]] += 1
                        gone[x["e"]] -= 1
                off = np.cumsum(gone)[:-1] > 0
                runs = int(off[:1].sum() + (off[1:] & ~off[:-1]).sum())
                rows.append((doc, len(b), int(off.sum()), runs, b[~off].tobytes()))
            yield pd.DataFrame(rows, columns=["id", "n_bytes", "n_removed", "n_spans", "kept"])

    out = mine.select("id", "text", "r", "k").mapInPandas(erase, "id long, n_bytes long, n_removed long, n_spans long, kept binary")
    return out.select(F.when(F.col("id") != NULL_ID, F.col("id")).alias("doc_id"), "n_bytes", "n_removed", "n_spans", "kept")


def op7_suffix_dedup(spark, sf_dir):
    from .common import documents
    return remove_repeats(documents(spark, sf_dir)).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
