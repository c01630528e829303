"""Toxicity by a learned lexicon, Levenshtein automata and context windows.

From a bounded sample of labelled rows, words and word stems are chosen that stand in toxic documents far more often
than chance allows; every term of the sample is tested. They form a trie; the Levenshtein automaton of its words (no edit
under five letters, one under nine, two beyond) is run over each distinct word of a text as one automaton over sets of
(trie node, edits), whose states are made when first met, so most words die within a few letters. A stem matches as the
beginning of a word, without edits; the words it was learned from stay in the trie for their misspellings. A word that
clean texts of the sample use is no misspelling. A hit's window of words tells quotation (quote marks around it, a verb
of saying beside it) from abuse.

Exact hits, misspelled hits and quoted hits are three features; their weights are fitted by ridge logistic regression
around stated prior weights. Labelled texts hold few misspellings, so each text with exact hits is used a second time
with a letter of each hit changed, under the same label. Words of clean texts are told from misspellings by the other
half of the sample while the weights are fitted, so that words which the sample lacks count as they will in new texts.

Learning uses rows of ``labels`` outside the held-out fold alone, ``SAMPLE_ROWS`` at most, those of smallest id hash;
near copies within the sample count once. Scoring reads whole texts and nothing but texts, with no shuffle.

Defined cases: null and empty texts score the base; with no labelled rows, or none toxic, every text scores below half;
repeated rows get equal scores; an id with several labels is toxic if one of them says so; an empty table gives an empty
result; columns beyond id and text don't travel.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import framed, released, settle

#: Labelled rows that are learned from, at most.
SAMPLE_ROWS = 12_000
WINDOW, MOST_WORDS, MOST_STATES, COUNTS_AT_ONCE = 8, 60_000, 20_000, 60_000
STEMS = (4, 5, 6, 7)
#: Signatures by which near copies within the sample are told.
TURNS = 4
EDGE = re.compile(r"^[^\w]+|[^\w]+$")
# Marks of quotation, and verbs of saying.
QUOTES = frozenset("\"'“”„«»‘’‹›`")
SAYING = frozenset("said says wrote writes called calls quoted quote quotes quoting shouted reported word words term insult slur sagte schrieb nannte zitierte dit écrit cité appelé dijo escribió citó llamó".split())
#: Prior weights: intercept, exact hits, misspelled hits, quoted hits; and how strongly they hold.
PRIOR, HOLD = np.array([-3.0, 1.2, 0.6, 0.2]), 1.0


def bare(word: str) -> str:
    return EDGE.sub("", word)


WORD, STEM, UNDER = 0, 1, 2


def edits_for(term: str, kind: int = WORD) -> int:
    """Edits that a term allows: none to a stem, one at most to a word under a stem."""
    return 0 if kind == STEM or len(term) < 5 else 1 if kind == UNDER or len(term) < 9 else 2


@dataclass
class Node:
    next: dict = field(default_factory=dict)
    word: int = -1
    stem: int = -1


class Lexicon:
    """Trie of words and stems, and the automaton over it. ``terms``: (text, kind, weight)."""

    def __init__(self, terms: list[tuple[str, int, float]]):
        self.terms = terms
        self.nodes = [Node()]
        for i, (text, kind, _) in enumerate(terms):
            at = 0
            for c in text:
                if c not in self.nodes[at].next:
                    self.nodes[at].next[c] = len(self.nodes)
                    self.nodes.append(Node())
                at = self.nodes[at].next[c]
            if kind == STEM:
                self.nodes[at].stem = i
            else:
                self.nodes[at].word = i
        self.budget = [0] * len(self.nodes)  # most edits of any word at or below a node
        for text, kind, _ in terms:
            at = 0
            for c in ["", *text]:
                at = self.nodes[at].next[c] if c else 0
                self.budget[at] = max(self.budget[at], edits_for(text, kind))
        self.reset()

    def reset(self) -> None:
        self.states: dict = {}
        self.moves: list[dict] = []
        self.ends: list = []
        self.start = self.state(self.closed({0: 0}))

    def closed(self, reached: dict[int, int]) -> dict[int, int]:
        """With the nodes that leaving out letters of a term leads to."""
        todo = list(reached)
        while todo:
            at = todo.pop()
            e = reached[at] + 1
            for child in self.nodes[at].next.values():
                if e <= self.budget[child] and e < reached.get(child, 99):
                    reached[child] = e
                    todo.append(child)
        return reached

    def state(self, reached: dict[int, int]) -> int:
        key = frozenset(reached.items())
        if key not in self.states:
            self.states[key] = len(self.moves)
            self.moves.append({})
            ends = [(e, self.nodes[n].word) for n, e in reached.items() if self.nodes[n].word >= 0 and e <= edits_for(*self.terms[self.nodes[n].word][:2])]
            stems = [(0, self.nodes[n].stem) for n, e in reached.items() if self.nodes[n].stem >= 0 and e == 0]
            self.ends.append((min(ends, default=None), min(stems, default=None), dict(reached)))
        return self.states[key]

    def step(self, state: int, c: str) -> int:
        reached: dict[int, int] = {}
        for at, e in self.ends[state][2].items():
            for letter, child in self.nodes[at].next.items():
                cost = e + (letter != c)
                if cost <= self.budget[child] and cost < reached.get(child, 99):
                    reached[child] = cost
            if e + 1 <= self.budget[at] and e + 1 < reached.get(at, 99):
                reached[at] = e + 1
        to = self.state(self.closed(reached)) if reached else -1
        self.moves[state][c] = to
        return to

    def find(self, word: str) -> tuple[int, int] | None:
        """(edits, term) of the nearest term, a stem if no word is nearer."""
        if len(self.moves) > MOST_STATES:
            self.reset()
        at, stem, moves = self.start, None, self.moves
        for c in word:
            to = moves[at].get(c)
            at = self.step(at, c) if to is None else to
            if at < 0:
                return stem
            if stem is None:
                stem = self.ends[at][1]
        return min((x for x in (self.ends[at][0], stem) if x is not None), default=None)


class Hits(dict):
    """Word as it stands in a lowered text -> (edits, term), or None; bounded. An ordinary word is no misspelling."""

    def __init__(self, lexicon: Lexicon, ordinary: frozenset[str] = frozenset()):
        super().__init__()
        self.lexicon, self.ordinary = lexicon, ordinary

    def __missing__(self, word: str):
        if len(self) > MOST_WORDS:
            self.clear()
        hit = self.lexicon.find(bare(word))
        self[word] = hit = None if hit and hit[0] and bare(word) in self.ordinary else hit
        return hit


def quoted(words: list[str], i: int) -> bool:
    """Whether a hit stands in quotation: between quote marks, or beside a verb of saying."""
    word = words[i]
    before, after = words[max(0, i - WINDOW) : i], words[i + 1 : i + 1 + WINDOW]
    opened = word[0] in QUOTES or any(w[0] in QUOTES for w in before)
    closed = word.rstrip(".,;:!?")[-1:] in QUOTES or any(w.rstrip(".,;:!?")[-1:] in QUOTES for w in after)
    return (opened and closed) or any(bare(w) in SAYING for w in (*before[-3:], *after[:3]))


def features(words: list[str], hits: Hits) -> tuple[float, float, float]:
    """Summed term weights of exact, misspelled and quoted hits among lowered words."""
    out = [0.0, 0.0, 0.0]
    for i, hit in enumerate(map(hits.__getitem__, words)):
        if hit:
            weight = hits.lexicon.terms[hit[1]][2]
            out[2 if quoted(words, i) else 1 if hit[0] else 0] += weight
    return tuple(min(x, 8.0) for x in out)


def misspelled(words: list[str], hits: Hits) -> list[str] | None:
    """The words with a letter of every exact hit changed where the automaton still meets the term; None if there is none."""
    out, changed = list(words), False
    for i, hit in enumerate(map(hits.__getitem__, words)):
        if hit and not hit[0]:
            core, at = bare(words[i]), len(hits.lexicon.terms[hit[1]][0]) // 2
            for letter in "xqzjk":
                other = words[i].replace(core, core[:at] + letter + core[at + 1 :], 1)
                found = hits[other]
                if found and found[0]:
                    out[i], changed = other, True
                    break
    return out if changed else None


def held_out(id_col: str = "doc_id") -> Column:
    """Whether a row belongs to the fold that nothing is learned from."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string")), F.lit(5)) == 0, F.lit(False))


def labelled_sample(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """(text, toxic) of at most ``rows`` labelled rows outside the held-out fold."""
    marks = labels.filter(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = marks.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    # ``chosen`` has at most ``rows`` rows of two numbers.
    return docs.select("doc_id", "text").filter(~held_out()).join(F.broadcast(chosen), "doc_id").filter(F.col("text").isNotNull()).select("text", "toxic")


def _signatures(words: list[str]) -> list[int]:
    """Smallest hashes of five words in a row under ``TURNS`` orders: near copies share most of them."""
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(" ".join(words[i : i + 5])) for i in range(max(1, len(words) - 4))], np.uint64)
    return [int((hashes * np.uint64(0x9E3779B97F4A7C15 * (2 * k + 1) % 2**64)).min()) - (1 << 63) for k in range(TURNS)]


def tail_log(toxic: int, clean: int, rate: float) -> float:
    """Natural log of the chance of so many toxic documents or more among all that hold a term."""
    n = toxic + clean
    terms = [math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) + k * math.log(rate) + (n - k) * math.log1p(-rate) for k in range(toxic, n + 1)]
    top = max(terms)
    return top + math.log(sum(math.exp(t - top) for t in terms))


def choose_terms(good: list[tuple[str, bool, int, int, int]], rate: float) -> list[tuple[str, int, float]]:
    """Terms from those beyond chance, (text, is_stem, toxic, clean, toxic documents of its commonest word). A stem is taken
    where it has clearly more documents than any one word of it, and stands for the words under it."""
    weight = lambda a, b: min(4.0, math.log((a + 0.5) / (b + 0.5)) - math.log(rate / (1 - rate)))
    stems: dict = {}
    for t, s, a, b, best in sorted(good, key=lambda x: (len(x[0]), x[0])):
        if s and a > 1.5 * best and not any(t[:k] in stems for k in STEMS if k < len(t)):
            stems[t] = (a, b)
    words = {t: (a, b) for t, s, a, b, _ in good if not s and not any(t[:k] in stems for k in STEMS)}
    return sorted([(t, STEM, weight(*ab)) for t, ab in stems.items()] + [(t, WORD, weight(*ab)) for t, ab in words.items()])


@dataclass
class Model:
    terms: list[tuple[str, int, float]]
    weights: np.ndarray
    ordinary: frozenset[str] = frozenset()

    def hits(self) -> Hits:
        return Hits(Lexicon(self.terms), self.ordinary)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 0.5 * (1 + np.tanh((self.weights[0] + x @ self.weights[1:]) / 2))


def fit_weights(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Ridge logistic regression around the prior, by Newton steps; hits never speak against toxicity."""
    design, w = np.hstack([np.ones((len(x), 1)), x]), PRIOR.copy()
    loss = lambda w: np.logaddexp(0, design @ w).sum() - y @ (design @ w) + HOLD * ((w - PRIOR) ** 2).sum() / 2
    for _ in range(50):
        p = 0.5 * (1 + np.tanh(design @ w / 2))
        gradient = design.T @ (p - y) + HOLD * (w - PRIOR)
        step = np.linalg.solve((design * (p * (1 - p))[:, None]).T @ design + HOLD * np.eye(4), gradient)
        size = 1.0
        while size > 1e-6 and loss(w - size * step) > loss(w):
            size /= 2
        w = w - size * step
        if np.abs(size * step).max() < 1e-8:
            break
    w[1:] = np.maximum(w[1:], 0)
    return w


def fit(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Model:
    sample = settle(labelled_sample(docs, labels, rows), "labelled")

    def sign(frames):
        for f in frames:
            signs = np.array([_signatures(t.lower().split()) for t in f["text"]], np.int64).reshape(-1, TURNS)
            yield f.assign(**{f"sign{k}": signs[:, k] for k in range(TURNS)})

    def counted(seen: Counter) -> pd.DataFrame:
        pairs = sorted({(t, s) for t, s, _ in seen})
        return pd.DataFrame({"term": [t for t, _ in pairs], "stem": [s for _, s in pairs], "toxic": [seen[t, s, 1] for t, s in pairs], "clean": [seen[t, s, 0] for t, s in pairs]})

    def count(frames):
        seen: Counter = Counter()
        for f in frames:
            for text, toxic in zip(f["text"], f["toxic"], strict=True):
                words = {bare(w) for w in text.lower().split()} - {""}
                terms = {(w, False) for w in words} | {(w[:k], True) for w in words for k in STEMS if len(w) > k}
                seen.update((t, s, int(bool(toxic))) for t, s in terms)
                if len(seen) > COUNTS_AT_ONCE:
                    yield counted(seen)
                    seen.clear()
        yield counted(seen)

    signed = "text string, toxic int, " + ", ".join(f"sign{k} long" for k in range(TURNS))
    once = sample.mapInArrow(released(framed(sign, signed)), signed)
    for k in range(TURNS):  # texts that share any signature are copies; the smallest of them stays
        first = Window.partitionBy(f"sign{k}", "toxic").orderBy(*[f"sign{j}" for j in range(TURNS)], F.xxhash64("text"), "text")
        once = once.withColumn("nth", F.row_number().over(first)).filter("nth = 1").drop("nth")
    once = settle(once.select("text", "toxic", F.pmod(F.xxhash64("sign0"), F.lit(2)).cast("int").alias("half")), "distinct-labelled")
    n, bad = once.agg(F.count("*"), F.coalesce(F.sum(F.col("toxic").cast("int")), F.lit(0))).first()
    if not 0 < bad < n:
        return Model([], PRIOR.copy())
    rate = bad / n
    held = "term string, stem boolean, toxic long, clean long"
    counts = settle(once.select("text", "toxic").mapInArrow(released(framed(count, held)), held).groupBy("term", "stem").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean")), "terms")
    limit = math.log(0.5 / max(counts.filter("toxic + clean >= 4").count(), 1))

    def beyond_chance(frames):
        for f in frames:
            yield f[[tail_log(a, b, rate) < limit for a, b in zip(f["toxic"].tolist(), f["clean"].tolist(), strict=True)]]

    good = counts.filter("toxic >= 4 AND toxic >= clean").mapInArrow(released(framed(beyond_chance, held)), held)
    words = counts.filter("NOT stem AND toxic > 0")
    prefixes = F.explode(F.array_distinct(F.array(*[F.substring("term", 1, k) for k in STEMS]))).alias("term")
    best = words.select("toxic", prefixes).groupBy("term").agg(F.max("toxic").alias("best"))
    # What comes back are the terms beyond chance of a sample whose rows are bounded: the lexicon itself.
    terms = choose_terms([tuple(r) for r in good.join(best, "term", "left").select("term", "stem", "toxic", "clean", F.coalesce("best", F.lit(0))).collect()], rate)
    terms = [terms[i] for i in needed(met_terms(once, terms), len(terms))]
    stems = {t: w for t, kind, w in terms if kind == STEM}
    if stems:  # words under a stem are kept for their misspellings
        under = words.filter("toxic >= 4 AND toxic >= clean").select("term", prefixes.alias("stem")).filter(F.col("stem").isin(list(stems))).distinct().collect()
        terms += sorted({(r["term"], UNDER, stems[r["stem"]]) for r in under if r["term"] not in stems})
    near = near_words(once, terms)
    seen = measured(once, terms, [ordinary(near, 1), ordinary(near, 0)])
    return Model(terms, fit_weights(seen[["a", "b", "c"]].to_numpy(float), seen["y"].to_numpy(float)), ordinary(near))


def met_terms(sample: DataFrame, terms: list) -> pd.Series:
    """Terms that each toxic text of the sample holds exactly."""

    def meet(frames):
        hits = Hits(Lexicon(terms))
        for f in frames:
            yield pd.DataFrame({"met": [sorted({h[1] for h in map(hits.__getitem__, t.lower().split()) if h and not h[0]}) for t in f["text"]]})

    return sample.filter("toxic = 1").select("text").mapInArrow(released(framed(meet, "met array<int>")), "met array<int>").toPandas()["met"]


def near_words(sample: DataFrame, terms: list) -> pd.DataFrame:
    """(word, half, toxic, clean): texts of each half of the sample that hold a word which misspells a term."""

    def meet(frames):
        hits = Hits(Lexicon(terms))
        for f in frames:
            rows = [(w, half, int(bool(y)), int(not y)) for t, y, half in zip(f["text"], f["toxic"], f["half"], strict=True) for w in sorted({bare(x) for x in t.lower().split() if (hits[x] or (0, 0))[0]})]
            yield pd.DataFrame(rows, columns=["word", "half", "toxic", "clean"])

    held = "word string, half int, toxic int, clean int"
    return sample.mapInArrow(released(framed(meet, held)), held).groupBy("word", "half").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean")).toPandas()


def ordinary(near: pd.DataFrame, half: int | None = None) -> frozenset[str]:
    """Words near a term that clean texts of the sample, or of a half of it, use no less often than toxic ones."""
    part = near if half is None else near[near["half"] == half]
    summed = part.groupby("word")[["toxic", "clean"]].sum()
    return frozenset(summed.index[(summed["clean"] > 0) & (summed["clean"] >= summed["toxic"])])


def measured(sample: DataFrame, terms: list, usual: list[frozenset[str]]) -> pd.DataFrame:
    """Features and label of each sampled text, and of its misspelled form if it has hits: two rows a text at most.
    ``usual``: ordinary words for either half of the sample."""

    def measure(frames):
        known = [Hits(Lexicon(terms), u) for u in usual]
        for f in frames:
            rows = []
            for t, y, half in zip(f["text"], f["toxic"], f["half"], strict=True):
                words = t.lower().split()
                for form in (words, misspelled(words, known[half])):
                    if form is not None:
                        rows.append((*features(form, known[half]), int(bool(y))))
            yield pd.DataFrame(rows, columns=["a", "b", "c", "y"])

    held = "a double, b double, c double, y int"
    return sample.mapInArrow(released(framed(measure, held)), held).toPandas()


def needed(met: pd.Series, n_terms: int) -> list[int]:
    """Terms that explain toxic texts by themselves. Copied passages bring words that stand only where stronger terms do:
    a rare term that explains no text beyond those of more frequent terms goes."""
    docs: list[set] = [set() for _ in range(n_terms)]
    for d, terms in enumerate(met):
        for t in terms:
            docs[t].add(d)
    most, covered, kept = max(map(len, docs), default=0), set(), []
    for t in sorted(range(n_terms), key=lambda t: (-len(docs[t]), t)):
        if docs[t] - covered or 5 * len(docs[t]) >= most:
            kept.append(t)
            covered |= docs[t]
    return sorted(kept)


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, held_out, score, predicted)."""

    def work(batches):
        hits = model.hits()
        for b in batches:
            scores = model.score(np.array([features((t or "").lower().split(), hits) for t in b.column(2).to_pylist()], float).reshape(-1, 3))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(scores), pa.array((scores >= 0.5).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    return docs.select(F.col(id_col).alias("doc_id"), held_out(id_col).alias("held_out"), F.col(text).cast("string").alias("text")).mapInArrow(released(work), f"doc_id {docs.schema[id_col].dataType.simpleString()}, held_out boolean, score double, predicted int")


def without_toxic(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """The rows whose text is predicted clean, with all their columns."""

    def keep(batches):
        hits = model.hits()
        for b in batches:
            texts = b.column(b.schema.get_field_index(text)).to_pylist()
            scores = model.score(np.array([features((t or "").lower().split(), hits) for t in texts], float).reshape(-1, 3))
            yield b.filter(pa.array(scores < 0.5))

    return docs.mapInArrow(released(keep), docs.schema)
