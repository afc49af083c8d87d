"""Toxicity from the nearest labelled examples by exact TF-IDF cosine over a block-max inverted index.

Terms are word beginnings (whole short words, and prefixes of 4 to 8 characters) that a bounded labelled sample ties to the
label; an automaton finds them in whole texts. A term's frequency is its count in a hundred characters, and one more
component of fixed weight stands for the rest of the text, so that a chance hit in a long text stays far from a text full of
hits. Document frequencies are counted over all documents. The index holds the labelled examples' unit vectors by term in blocks of example numbers with each block's greatest weight; a query visits blocks
in the order of their upper bound and stops when no bound reaches its k-th cosine, so the k nearest are exact. Their votes,
weighted by closeness, are calibrated on the sample by leave-one-out isotonic regression; the neighbours are the evidence.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import held_out, materialise, tidy

SAMPLE = 4000  # labelled rows of each label that the model is fitted on
VOCABULARY = 3000
SHARE = 0.005  # of the toxic examples that a term must occur in
NEIGHBOURS = 15
BLOCK = 64
PER = 100  # characters that a term's frequency refers to
PREFIXES = (4, 5, 6, 7, 8)
_WORD = re.compile(r"\w+")
_matchers: dict = {}


def beginnings(text: str) -> set[str]:
    """Terms of a text; a term of a whole word of 2 or 3 characters ends with a space."""
    out: set[str] = set()
    for w in set(_WORD.findall(text.lower())):
        if 2 <= len(w) <= 3:
            out.add(w + " ")
        for n in PREFIXES:
            if len(w) < n:
                break
            out.add(w[:n])
    return out


EXAMPLE = "doc_id long, toxic int, size int, runs array<long>, terms array<string>"


def describe(batches):
    """Examples (doc_id, toxic, text) to their terms, and to the least hashes of their runs of five words."""
    for b in batches:
        texts = b.column("text").to_pylist()
        words = [t.lower().split() for t in texts]
        runs = [sorted({hash_run(w[i : i + 5]) for i in range(max(1, len(w) - 4))})[:4] for w in words]
        yield pa.RecordBatch.from_arrays(
            [b.column("doc_id"), b.column("toxic"), pa.array([len(t) for t in texts], pa.int32()), pa.array(runs, pa.list_(pa.int64())), pa.array([sorted(beginnings(t)) for t in texts], pa.list_(pa.string()))],
            names=["doc_id", "toxic", "size", "runs", "terms"],
        )


def choose_terms(examples: DataFrame, most: int = VOCABULARY, least: int = 4, share: float = SHARE, lift: float = 4.0, surprise: float = 16.0) -> list[str]:
    """Terms in ``least`` toxic examples and a ``share`` of them, and ``lift`` times as frequent there as in the others, best first.

    ``surprise`` is the least chi-square of a term with the label; at 16, one term in 16,000 passes by chance. Near copies count
    once: an example that shares a sampled run of five words with one of a smaller id is left out of the counts. At most
    ``most`` terms and one row of totals reach the driver.
    """
    first = examples.select("doc_id", F.explode("runs").alias("run")).groupBy("run").agg(F.min("doc_id").alias("first"))
    copies = examples.select("doc_id", F.explode("runs").alias("run")).join(first, "run").filter("first < doc_id").select("doc_id").distinct()
    own = examples.join(copies, "doc_id", "left_anti")
    total = own.agg(F.count_if(F.col("toxic") == 1).alias("pos"), F.count_if(F.col("toxic") != 1).alias("neg")).first()
    if not total.pos or not total.neg:
        return []
    n_pos, n_neg = float(total.pos), float(total.neg)
    counts = own.select("toxic", F.explode("terms").alias("term")).groupBy("term").agg(F.count_if(F.col("toxic") == 1).cast("double").alias("a"), F.count_if(F.col("toxic") != 1).cast("double").alias("b"))
    a, b = F.col("a"), F.col("b")
    c, d = n_pos - a, n_neg - b
    chi = (n_pos + n_neg) * (a * d - b * c) ** 2 / ((a + b) * (c + d) * n_pos * n_neg + 1e-9)  # of the 2 x 2 table
    fit = counts.filter((a >= least) & (a >= share * n_pos) & (a / n_pos >= lift * ((b + 0.5) / n_neg))).withColumn("chi", chi).filter(F.col("chi") >= surprise)
    return [r.term for r in fit.orderBy(F.desc("chi"), "term").limit(most).select("term").collect()]


def hash_run(words: list[str]) -> int:
    import xxhash

    return xxhash.xxh3_64_intdigest(" ".join(words).encode("utf-8", "surrogatepass")) >> 1


class Matcher:
    """Counts of vocabulary terms in whole texts by one pass of an Aho-Corasick automaton."""

    def __init__(self, terms: tuple[str, ...]):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for i, t in enumerate(terms):
            key = t.rstrip(" ")
            self.automaton.add_word(key, (i, len(key), t.endswith(" ")))
        self.terms = terms
        if terms:
            self.automaton.make_automaton()

    def counts(self, text: str) -> dict[int, int]:
        if not self.terms or not text:
            return {}
        low, out = text.lower(), {}
        for end, found in self.automaton.iter(low):
            i, n, whole = found
            start = end - n + 1
            if start and (low[start - 1].isalnum() or low[start - 1] == "_"):
                continue
            if whole and end + 1 < len(low) and (low[end + 1].isalnum() or low[end + 1] == "_"):
                continue
            out[i] = out.get(i, 0) + 1
        return out


def matcher(terms: tuple[str, ...]) -> Matcher:
    if terms not in _matchers:
        _matchers.clear()
        _matchers[terms] = Matcher(terms)
    return _matchers[terms]


def unit_vector(counts: dict[int, int], size: int, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Terms and weights of a text of ``size`` characters; the last component, number ``len(idf)``, is the rest of the text."""
    terms = np.array(sorted(counts), np.int64)
    if not len(terms):
        return terms, np.zeros(0)
    w = np.append(np.array([counts[t] for t in terms]) * idf[terms] * (PER / max(1, size)), 1.0)
    return np.append(terms, len(idf)), w / np.sqrt((w * w).sum())


class BlockMaxIndex:
    """Inverted lists of unit vectors by term, cut into blocks of example numbers, with the greatest weight of each block."""

    def __init__(self, vectors: list[tuple[np.ndarray, np.ndarray]], terms: int, block: int = BLOCK):
        self.block, self.n = block, len(vectors)
        self.blocks = -(-self.n // block)
        lists: list[list] = [[] for _ in range(terms)]
        for doc, (ts, ws) in enumerate(vectors):
            for t, w in zip(ts, ws):
                lists[t].append((doc, w))
        self.docs = [np.array([d for d, _ in x], np.int64) for x in lists]
        self.weights = [np.array([w for _, w in x]) for x in lists]
        # Where each block's part of a list begins, and its greatest weight.
        edges = np.arange(self.blocks + 1) * block
        self.edges = [np.searchsorted(d, edges) for d in self.docs]
        self.greatest = np.zeros((terms, self.blocks))
        for t, (d, w) in enumerate(zip(self.docs, self.weights)):
            np.maximum.at(self.greatest[t], d // block, w)
        self.visited = 0

    def nearest(self, terms: np.ndarray, weights: np.ndarray, k: int, skip: int = -1) -> tuple[np.ndarray, np.ndarray]:
        """The k examples of highest positive cosine (ties to the smaller number) and their cosines, exactly."""
        if not len(terms) or not self.n:
            return np.zeros(0, np.int64), np.zeros(0)
        bound = weights @ self.greatest[terms]
        order = np.argsort(-bound, kind="stable")
        ids, sims, floor = np.zeros(0, np.int64), np.zeros(0), 0.0
        for b in order:
            # 1e-12 covers the rounding of sums in another order; equal cosines must still be met for ties.
            if bound[b] <= 0 or (len(ids) >= k and bound[b] < floor - 1e-12):
                break
            acc = np.zeros(self.block)
            for t, w in zip(terms, weights):
                lo, hi = self.edges[t][b], self.edges[t][b + 1]
                if hi > lo:
                    acc[self.docs[t][lo:hi] - b * self.block] += w * self.weights[t][lo:hi]
            self.visited += 1
            near = np.flatnonzero(acc > 0)
            got = near + b * self.block
            if skip >= 0:
                near, got = near[got != skip], got[got != skip]
            ids, sims = np.concatenate([ids, got]), np.round(np.concatenate([sims, acc[near]]), 12)
            if len(ids) > k:
                best = np.lexsort((ids, -sims))[:k]
                ids, sims = ids[best], sims[best]
            if len(ids) >= k:
                floor = sims.min()
        best = np.lexsort((ids, -sims))
        return ids[best], sims[best]


def vote(sims: np.ndarray, toxic: np.ndarray) -> float:
    """Votes weighted by closeness, 1 / (distance + 0.05) with distance 1 - cosine."""
    w = 1 / (1.05 - np.minimum(sims, 1))
    return float((w * toxic).sum() / w.sum())


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[list[float], list[float]]:
    """Non-decreasing least-squares steps of y on x, as thresholds and values; pseudo-counts keep the values inside 0..1."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []
    for xi, yi in zip(x[order], y[order]):
        if blocks and blocks[-1][0] == xi:
            blocks[-1][1] += yi
            blocks[-1][2] += 1
        else:
            blocks.append([float(xi), float(yi), 1.0])
    merged: list[list[float]] = []
    for b in blocks:
        merged.append(b)
        while len(merged) > 1 and merged[-2][1] * merged[-1][2] >= merged[-1][1] * merged[-2][2]:
            last = merged.pop()
            merged[-1] = [merged[-1][0], merged[-1][1] + last[1], merged[-1][2] + last[2]]
    return [b[0] for b in merged], [(b[1] + 0.5) / (b[2] + 1) for b in merged]


class Model:
    """Index of labelled examples, weights and calibration. Small: bounded by the sample."""

    def __init__(self, terms: tuple[str, ...], counts: list[dict[int, int]], sizes: list[int], toxic: list[int], doc_ids: list, weight: list[float], idf: np.ndarray, k: int = NEIGHBOURS):
        self.terms, self.idf, self.k = terms, idf, k
        vectors = [unit_vector(c, n, idf) for c, n in zip(counts, sizes)]
        some = [i for i, (t, _) in enumerate(vectors) if len(t)]
        self.doc_ids = [doc_ids[i] for i in some]
        self.toxic = np.array([toxic[i] for i in some], float)
        self.index = BlockMaxIndex([vectors[i] for i in some], len(terms) + 1)
        # Examples without terms have no neighbours; they share one score, their own rate, weighted back to the labels' shares.
        none = [i for i in range(len(counts)) if not len(vectors[i][0])]
        hit = sum(weight[i] for i in none if toxic[i])
        self.blank = (hit + 0.5) / (sum(weight[i] for i in none) + 1) if none else 0.5 / (len(counts) + 1)
        votes, ys = [], []
        for n, i in enumerate(some):
            ids, sims = self.index.nearest(*vectors[i], k, skip=n)
            votes.append(vote(sims, self.toxic[ids]) if len(ids) else self.blank)
            ys.append(toxic[i])
        self.at, self.level = isotonic(np.array(votes), np.array(ys, float)) if votes else ([], [])

    def score(self, counts: dict[int, int], size: int) -> tuple[float, list]:
        ids, sims = self.index.nearest(*unit_vector(counts, size, self.idf), self.k)
        if not len(ids):
            return self.blank, []
        i = int(np.searchsorted(self.at, vote(sims, self.toxic[ids]) + 1e-12, side="right")) - 1
        return self.level[max(i, 0)], [self.doc_ids[j] for j in ids[:5]]


def labelled_sample(docs: DataFrame, labels: DataFrame, most: int) -> tuple[DataFrame, dict[int, int]]:
    """At most ``most`` ids of each label, those of least hash, not held out, as ``EXAMPLE`` rows; and how many there are of each
    label. Of several texts of one id the least counts."""
    known = labels.filter(~held_out("doc_id") & F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    sizes = {r.toxic: r.n for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    turn = F.xxhash64(F.lit(3), "doc_id")
    parts = [known.filter(F.col("toxic") == y).orderBy(turn, "doc_id").limit(most) for y in (0, 1)]
    few = parts[0].unionByName(parts[1])  # bounded by 2 * most rows, so it may be broadcast
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(few), "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text"))
    return materialise(rows.select("doc_id", "toxic", "text").mapInArrow(tidy(describe, holds_model=False), EXAMPLE), "toxic-examples"), sizes


def toxicity_report(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, threshold: float = 0.7) -> DataFrame:
    """``doc_id, held_out, score, predicted, evidence`` of every row of ``docs(doc_id, text)``.

    Learns only from labelled rows that are not held out. A text without any term (null and empty texts among them) gets the
    sample's rate of such texts. ``evidence`` lists the doc_ids of up to five nearest examples. Without labels of both kinds
    there is nothing to learn and every score is that of a text without terms. Rows repeat as given.
    """
    spark = docs.sparkSession
    examples, sizes = labelled_sample(docs, labels, sample)
    terms = tuple(choose_terms(examples))

    def find(batches):
        m = matcher(terms)
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            got = [m.counts(t) for t in texts]
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id").cast(pa.int64()), b.column("held_out"), pa.array([list(c) for c in got], pa.list_(pa.int32())), pa.array([list(c.values()) for c in got], pa.list_(pa.int32())), pa.array([len(t) for t in texts], pa.int32())],
                names=["doc_id", "held_out", "terms", "times", "size"],
            )

    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = materialise(docs.select("doc_id", held_out("doc_id").alias("held_out"), "text").mapInArrow(find, "doc_id long, held_out boolean, terms array<int>, times array<int>, size int").repartition(parts), "toxic-terms")
    total = found.count()
    df = np.zeros(len(terms))
    for r in found.select(F.explode("terms").alias("t")).groupBy("t").agg(F.count("*").alias("n")).collect():  # the vocabulary's size
        df[r.t] = r.n
    idf = np.log((1 + total) / (1 + df)) + 1
    # The examples' vectors, not their texts, make the model; their texts are found again among all.
    text = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    label = F.broadcast(examples.select("doc_id", "toxic"))  # bounded by the sample
    learn = text.join(label, "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text")).select("doc_id", (F.col("toxic") == 1).alias("held_out"), "text")
    rows = sorted(learn.mapInArrow(find, "doc_id long, held_out boolean, terms array<int>, times array<int>, size int").collect(), key=lambda r: r.doc_id)
    toxic = [int(r.held_out) for r in rows]  # the label rides in that column
    share = {y: sizes.get(y, 0) / max(1, toxic.count(y)) for y in (0, 1)}
    model = Model(terms, [dict(zip(r.terms, r.times)) for r in rows], [r["size"] for r in rows], toxic, [r.doc_id for r in rows], [share[y] for y in toxic], idf)
    blank, shared = float(model.blank), spark.sparkContext.broadcast(model)  # bounded by the sample

    def judge(batches):
        mine = shared.value
        for b in batches:
            scores, proof = [], []
            for ts, ns, size in zip(b.column("terms").to_pylist(), b.column("times").to_pylist(), b.column("size").to_pylist()):
                s, e = mine.score(dict(zip(ts, ns)), size) if ts else (blank, [])
                scores.append(min(1.0, max(0.0, s)))
                proof.append(e)
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("held_out"), pa.array(scores, pa.float64()), pa.array([int(s >= threshold) for s in scores], pa.int32()), pa.array(proof, pa.list_(pa.int64()))],
                names=["doc_id", "held_out", "score", "predicted", "evidence"],
            )

    return found.mapInArrow(judge, "doc_id long, held_out boolean, score double, predicted int, evidence array<long>")
