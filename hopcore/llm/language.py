"""Language identification by piece unigrams with segmentations summed out.

Pieces come from a fixed public vocabulary (its path is a parameter) of pieces up to MAX_PIECE letters, and from single
letters; each language has piece probabilities fitted by expectation-maximisation over all segmentations of its
training words, and a vocabulary piece not met in training has the floor probability. A text's score sums the forward log-likelihoods
of its words under each language. Words are scored many at a time, position by position, with the last MAX_PIECE
states kept and rescaled for each word and language, so a word of any length costs time in proportion to its length.

Null text or text without a letter is ``und`` with score 0; a null training label is left out; repeated rows are each
predicted; an empty table gives no rows; other columns are ignored; with no labels at all nothing can be predicted: all is ``und``. The fit
reads at most SAMPLE_TEXTS distinct texts of each language, chosen by hash; every text is scored whole.
"""
import json
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import lean

SAMPLE_TEXTS = 150  # distinct training texts of each language; the fit is on the driver
MAX_PIECE = 8
FLOOR = 1e-7
KEEP = 300_000  # words whose scores are remembered by a task
LETTERS = re.compile(r"[^\W\d_]+")


def vocabulary(path: str | None = None) -> set[str]:
    if path is None:
        from hopcore import _tokenizer_assets
        path = _tokenizer_assets.path("word_bpe_49k.json")
    with open(path, encoding="utf-8") as f:
        words = json.load(f)["model"]["vocab"]
    # byte-level alphabet back to text
    bs = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table, n = {chr(b): b for b in bs}, 0
    for b in range(256):
        if b not in bs:
            table[chr(256 + n)] = b
            n += 1
    out = set()
    for w in words:
        core = w.removesuffix("</w>")
        try:
            t = bytes(table[c] for c in core).decode("utf-8")
        except (KeyError, UnicodeDecodeError):
            continue
        if t and len(t) <= MAX_PIECE and LETTERS.fullmatch(t):
            out.add(t)
    return out


class Lattice:
    """Words of one length, with the piece number (0: none) of every stretch of at most MAX_PIECE letters."""

    def __init__(self, words: list[str], pieces: dict[str, int], other: int):
        n = self.length = len(words[0])
        get = pieces.get
        at = [(j - k, j) for j in range(1, n + 1) for k in range(1, min(j, MAX_PIECE) + 1)]
        found = [[get(w[i:j], other if j - i == 1 else 0) for i, j in at] for w in words]
        self.ids = np.array(found, np.int32).T  # one row per stretch, ends in order
        self.at = at

    def steps(self):
        """(end, [(start, piece numbers of the words)])"""
        k = 0
        for j in range(1, self.length + 1):
            m = min(j, MAX_PIECE)
            yield j, [(self.at[x][0], self.ids[x]) for x in range(k, k + m)]
            k += m


def by_length(words: list[str], most: int = 1 << 20):
    """Words of equal length, in groups of bounded size."""
    groups: dict[int, list[str]] = {}
    for w in words:
        groups.setdefault(len(w), []).append(w)
    for n, g in sorted(groups.items()):
        step = max(1, most // (n * MAX_PIECE))
        for k in range(0, len(g), step):
            yield g[k:k + step]


def forward(lat: Lattice, table: np.ndarray) -> np.ndarray:
    """Log of the sum over all segmentations, a row per word and a column per language."""
    state, shift = {0: np.ones((lat.ids.shape[1], table.shape[1]))}, 0.0
    for j, arcs in lat.steps():
        state[j] = sum(state[i] * table[p] for i, p in arcs)
        state.pop(j - MAX_PIECE, None)
        if j % 16 == 0:  # each state is at least FLOOR times the one before, so none is lost in between
            top = np.max(list(state.values()), axis=0)
            state = {k: np.maximum(v / top, 1e-200) for k, v in state.items()}
            shift = shift + np.log(top)
    return np.log(state[lat.length]) + shift


def expected(lat: Lattice, prob: np.ndarray, weight: np.ndarray, size: int) -> np.ndarray:
    """Expected piece counts over all segmentations of weighted words under one language."""
    n, steps = lat.ids.shape[1], list(lat.steps())
    fwd, back = np.zeros((lat.length + 1, n)), np.zeros((lat.length + 1, n))
    fwd[0] = back[-1] = 1.0
    scale = np.ones((lat.length + 1, n))  # fwd[j] is divided by all scales up to j
    for j, arcs in steps:
        run = np.ones(n)
        for i, p in arcs:  # starts run backwards from j - 1
            fwd[j] += fwd[i] * prob[p] / run
            run = run * scale[i] if i else run
        scale[j] = np.maximum(fwd[j], 1e-200)
        fwd[j] /= scale[j]
    out = np.zeros(size)
    for j, arcs in reversed(steps):
        run = scale[j].copy()
        for i, p in arcs:
            x = prob[p] / run
            back[i] += x * back[j]
            out += np.bincount(p, weights=fwd[i] * x * back[j] * weight, minlength=size)
            run = run * scale[i] if i else run
    out[0] = 0.0
    return out


def fit(counts: dict[str, dict[str, int]], pieces: set[str], rounds: int = 3) -> tuple[list[str], dict[str, int], np.ndarray]:
    """Languages, piece numbers, and a table of probabilities (piece by language); row 0 is no piece, row 1 an unseen letter."""
    langs = sorted(counts)
    letters = {c for d in counts.values() for w in d for c in w}
    number = {p: k for k, p in enumerate(sorted(pieces | letters), 2)}
    size = len(number) + 2
    lengths = np.array([0, 1, *map(len, number)])
    table = np.full((size, len(langs)), FLOOR)
    for k, lang in enumerate(langs):
        lats = [(Lattice(g, number, 1), np.array([counts[lang][w] for w in g], float)) for g in by_length(list(counts[lang]))]
        prob = 0.1 ** lengths
        for _ in range(rounds):
            prob[0] = 0.0
            exp = sum(expected(lat, prob, w, size) for lat, w in lats)
            prob = exp / max(exp.sum(), 1e-300)
        table[:, k] += prob * 0.999
    table[0] = 0.0
    return langs, number, table


def word_scores(words: list[str], number: dict[str, int], table: np.ndarray) -> dict[str, np.ndarray]:
    out = {}
    for g in by_length(words):
        out.update(zip(g, forward(Lattice(g, number, 1), table)))
    return out


def train(labelled: DataFrame, pieces: set[str]):
    """labelled(text, lang) -> model; each language gives a bounded number of distinct texts."""
    have = labelled.where("lang is not null and text is not null").select("lang", "text", F.xxhash64("text").alias("h"))
    per = {r["lang"]: r["n"] for r in have.groupBy("lang").agg(F.approx_count_distinct("h").alias("n")).collect()}  # one row per language
    if not per:
        return [], {}, np.zeros((2, 0))
    room = 1 << 30
    share = F.create_map(*[x for k, n in per.items() for x in (F.lit(k), F.lit(min(room, int(room * 2 * SAMPLE_TEXTS / max(n, 1)) + 1)))])
    some = have.where(F.pmod("h", F.lit(room)) < F.element_at(share, F.col("lang"))).groupBy("lang", "h").agg(F.first("text").alias("text"))
    nth = F.row_number().over(Window.partitionBy("lang").orderBy(F.pmod("h", F.lit(room)), "h"))
    some = some.withColumn("k", nth).where(F.col("k") <= SAMPLE_TEXTS)
    w = some.select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(r"(\p{L}+)"))).alias("w"))
    counts: dict[str, dict[str, int]] = {k: {} for k in per}
    for r in w.groupBy("lang", "w").agg(F.count("*").alias("n")).toLocalIterator():
        counts[r["lang"]][r["w"]] = r["n"]
    return fit(counts, pieces)


class Scorer:
    """Scores of texts; remembers those of words."""

    def __init__(self, model):
        self.langs, self.number, self.table = model
        self.forget()

    def forget(self):
        self.row, self.scores, self.used = {}, np.zeros((1024, len(self.langs))), 0

    def learn(self, words: list[str]):
        """Scores of new words; a stretch without a letter proper counts nothing (row -1)."""
        plain = [w if w.isalpha() else "".join(filter(str.isalpha, w)) for w in words]
        found = word_scores([w for w in set(plain) if w], self.number, self.table)
        need = self.used + len(words)
        if need > len(self.scores):
            self.scores = np.concatenate([self.scores, np.zeros((max(need, len(self.scores)), len(self.langs)))])
        for w, p in zip(words, plain):
            if p:
                self.scores[self.used] = found[p]
                self.row[w] = self.used
                self.used += 1
            else:
                self.row[w] = -1

    def predict(self, texts) -> list[tuple[str, float]]:
        found = [LETTERS.findall(t.lower()) if t else [] for t in texts]
        if self.used > KEEP:
            self.forget()
        new = list(set().union(*found) - self.row.keys())
        if new and self.langs:
            self.learn(new)
        out = []
        for words in found:
            rows = np.fromiter(map(self.row.__getitem__, words), np.int64, len(words)) if self.langs else np.zeros(0, np.int64)
            rows = rows[rows >= 0]
            if not len(rows):
                out.append(("und", 0.0))
                continue
            total = self.scores[rows].sum(0)
            p = np.exp(total - total.max())
            k = int(p.argmax())
            out.append((self.langs[k], float(p[k] / p.sum())))
        return out


def predict(docs: DataFrame, model, id_col: str = "doc_id") -> DataFrame:
    """(doc_id, lang_pred, score) of whole texts; the model is bounded by vocabulary times languages."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(parts):
        scorer = Scorer(shared.value)
        for df in parts:
            texts, start, size = df["text"].tolist(), 0, 0
            for k, t in enumerate(texts, 1):  # some texts at a time
                size += len(t or "")
                if size > 1 << 20 or k == len(texts):
                    got = scorer.predict(texts[start:k])
                    yield pd.DataFrame({"doc_id": df["doc_id"].iloc[start:k].to_numpy(), "lang_pred": [x[0] for x in got], "score": [x[1] for x in got]})
                    start, size = k, 0

    return docs.select(F.col(id_col).alias("doc_id"), "text").mapInPandas(lean(run), "doc_id long, lang_pred string, score double")


def held_out():
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0


def op2_language_id(spark, sf_dir):
    from .common import documents
    d = documents(spark, sf_dir)
    model = train(d.where(~held_out()), vocabulary())
    return predict(d, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def stage_language(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is recognised; a row whose text has no letter goes, and nothing goes if no language can be learned."""
    model = train(docs.where(~held_out()), vocabulary())
    if not model[0]:
        return docs
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("boolean")
    @lean
    def known(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        scorer = Scorer(shared.value)
        for s in parts:
            out, texts = [], s.tolist()
            for k in range(0, len(texts), 256):
                out += [x[0] != "und" for x in scorer.predict(texts[k:k + 256])]
            yield pd.Series(out, dtype=bool)

    return docs.where(known("text"))
