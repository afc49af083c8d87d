"""Language identification by cross-parsing against suffix automata of labelled text.

For each language a suffix automaton of a bounded labelled sample gives longest-match lengths: a text is parsed greedily into
the longest phrases that the sample contains, and the language that needs the fewest phrases per letter wins. Phrases run on
over words (letter runs with one space before each). A text is parsed in windows of ``WINDOW`` characters, the only places
where a phrase must end; the windows of many texts are parsed side by side under all languages.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import held_out, resident, spans, tidy

SAMPLE_DOCS = 90  # per language
SAMPLE_CHARS = 30_000  # per language, after cleaning
PASSAGE_CHARS = 1_400  # of a sample document, from a place that its hash gives
CHUNK_WORDS = 40
WINDOW = 1024
POOL_CHARS = 1_000_000
_RUNS = re.compile(r"[^\W\d_]+")


def letter_line(text: str) -> str:
    """The letter runs of a text in lower case, one space before each."""
    runs = _RUNS.findall(text.lower())
    if not runs:
        return ""
    if not text.isascii() and not "".join(runs).isalpha():  # the pattern takes numerals such as a half for letters
        runs = "".join(ch if ch.isalpha() else " " for ch in " ".join(runs)).split()
    return " " + " ".join(runs) if runs else ""


def suffix_automaton(text: str) -> tuple[np.ndarray, dict[str, int]]:
    """Transition table (states x alphabet, -1 for none) of the automaton of all substrings of ``text``; letter codes from 1.
    Column 0 stands for every other character and leads nowhere."""
    nxt: list[dict[str, int]] = [{}]
    link, length, last = [-1], [0], 0
    for ch in text:
        cur = len(nxt)
        nxt.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p >= 0 and ch not in nxt[p]:
            nxt[p][ch] = cur
            p = link[p]
        if p >= 0:
            q = nxt[p][ch]
            if length[p] + 1 == length[q]:
                link[cur] = q
            else:
                copy = len(nxt)
                nxt.append(dict(nxt[q]))
                length.append(length[p] + 1)
                link.append(link[q])
                while p >= 0 and nxt[p].get(ch) == q:
                    nxt[p][ch] = copy
                    p = link[p]
                link[q] = link[cur] = copy
        last = cur
    code = {ch: i + 1 for i, ch in enumerate(sorted(set(text)))}
    table = np.full((len(nxt), len(code) + 1), -1, np.int32)
    for state, row in enumerate(nxt):
        for ch, to in row.items():
            table[state, code[ch]] = to
    return table, code


class CrossParser:
    """Phrase counts of texts under each language's automaton."""

    def __init__(self, samples: tuple[tuple[str, str], ...]):
        self.names = [n for n, _ in samples]
        built = [suffix_automaton(text) for _, text in samples]
        letters = sorted({ch for _, code in built for ch in code})
        self.lookup = np.zeros(0x110000, np.int16)
        self.lookup[[ord(ch) for ch in letters]] = np.arange(1, len(letters) + 1)
        self.width = len(letters) + 1
        # One table for all: a language's states follow those of the languages before it.
        self.roots = np.cumsum([0, *(len(t) for t, _ in built)])[:-1, None]
        tables = []
        for root, (table, code) in zip(self.roots[:, 0], built):
            wide = np.full((len(table), self.width), -1, np.int32)
            for ch, i in code.items():
                wide[:, self.lookup[ord(ch)]] = np.where(table[:, i] < 0, -1, table[:, i] + root)
            tables.append(wide)
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)

    def windows(self, codes: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """languages x windows numbers of phrases. A character that a sample lacks is a phrase of its own."""
        by_size = np.argsort(-sizes, kind="stable")
        at, many = starts[by_size], sizes[by_size]
        state = np.repeat(self.roots, len(at), axis=1)
        count = np.zeros(state.shape, np.int32)
        live = len(at)
        for j in range(int(many[0]) if len(many) else 0):
            live = int(np.searchsorted(-many[:live], -j, side="left"))
            c, now = codes[at[:live] + j], state[:, :live]
            to = self.table[now * self.width + c]
            cut = to < 0
            if cut.any():
                # A new phrase begins with the character that the old one could not take.
                row, lane = np.nonzero(cut)
                root = self.roots[row, 0]
                again = self.table[root * self.width + c[lane]]
                count[row, lane] += (now[row, lane] != root).astype(np.int32) + (again < 0)
                to[row, lane] = np.where(again < 0, root, again)
            state[:, :live] = to
        count += state != self.roots
        out = np.empty_like(count)
        out[:, by_size] = count
        return out

    def totals(self, texts: list[str]) -> np.ndarray:
        """texts x (languages + 1): phrases under each language, and letters."""
        out = np.zeros((len(texts), len(self.names) + 1))
        for at, upto in spans(texts, POOL_CHARS):
            lines = [letter_line(t) for t in texts[at:upto]]
            sizes = np.array([len(x) for x in lines], np.int64)
            out[at:upto, -1] = sizes - [x.count(" ") for x in lines]
            codes = self.lookup[np.frombuffer("".join(lines).encode("utf-32-le", "surrogatepass"), "<u4")].astype(np.int64)
            parts = -(-sizes // WINDOW)
            owner = np.repeat(np.arange(len(lines)), parts)
            place = np.arange(len(owner)) - np.repeat(np.cumsum(parts) - parts, parts)
            starts = (np.cumsum(sizes) - sizes)[owner] + place * WINDOW
            found = self.windows(codes, starts, np.minimum(WINDOW, sizes[owner] - place * WINDOW))
            np.add.at(out[at:upto, :-1], owner, found.T)
        return out


def parser(samples: tuple[tuple[str, str], ...]) -> CrossParser:
    return resident(samples, lambda: CrossParser(samples))


def fit(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, sample_chars: int = SAMPLE_CHARS, passage_chars: int = PASSAGE_CHARS) -> tuple[tuple[str, str], ...]:
    """A bounded sample of text for each language: the rows of least hash among those with a language that are not held out.

    At most about ``sample_docs`` documents of a language, a passage of ``passage_chars`` characters of each, reach the driver;
    the sample keeps ``sample_chars`` of them.
    """
    rows = docs.filter(~held_out("doc_id") & F.col("lang").isNotNull() & (F.length("text") > 0)).select("doc_id", "lang", "text")
    many = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row per language
    if not many:
        return ()
    keep = F.create_map(*(x for k, n in many.items() for x in (F.lit(k), F.lit(min(1.0, 2.0 * sample_docs / n)))))
    hashed = F.xxhash64(F.lit(5), "doc_id", "text")
    place = 1 + F.pmod(F.xxhash64(F.lit(6), "doc_id", "text"), F.greatest(F.length("text") - passage_chars, F.lit(0)) + 1)
    # Hash sampling first, so that the rest is small whatever the table's size; then the least hashes of each language.
    few = rows.filter(F.pmod(hashed, F.lit(1_000_000)) < keep[F.col("lang")] * 1_000_000)
    few = few.select("lang", F.struct(hashed.alias("h"), F.substring("text", place.cast("int"), F.lit(passage_chars)).alias("t")).alias("x"))
    got = few.groupBy("lang").agg(F.slice(F.array_sort(F.collect_list("x")), 1, sample_docs).alias("xs")).collect()
    chunks = {r.lang: [c for x in r.xs for c in _chunks(x.t)] for r in got}
    chunks = {k: v for k, v in sorted(chunks.items()) if v}
    clean = _cleaned(chunks)
    return tuple((k, (" " + " ".join(v))[:sample_chars]) for k, v in clean.items())


def _chunks(text: str) -> list[str]:
    words = letter_line(text).split()
    return [" ".join(words[i : i + CHUNK_WORDS]) for i in range(0, len(words), CHUNK_WORDS)]


def _cleaned(chunks: dict[str, list[str]]) -> dict[str, list[str]]:
    """Without the chunks that the other half of the sample takes for another language: labelled documents quote other ones.
    A language keeps its sample as it is if less than half of it would stay."""
    out = {k: [] for k in chunks}
    for half in (0, 1):
        held = {k: v[half::2] for k, v in chunks.items()}
        p = CrossParser(tuple((k, " " + " ".join(v[1 - half :: 2])) for k, v in chunks.items()))
        for i, (k, v) in enumerate(held.items()):
            if v:
                tot = p.totals(v)[:, :-1]
                out[k] += [c for c, own, best in zip(v, tot[:, i], tot.min(axis=1)) if own <= best]
    return {k: out[k] if 2 * len(out[k]) >= len(v) else v for k, v in chunks.items()}


def identify(docs: DataFrame, samples: tuple[tuple[str, str], ...], bits: float = 6.0) -> DataFrame:
    """``doc_id, held_out, lang_pred, score, phrases_per_letter`` of every row of ``docs(doc_id, text)``.

    ``score`` is the winner's share if each phrase costs ``bits`` bits. ``und`` with score 0 where the text is null or has no
    letter, or where there is no sample at all; equal counts go to the first language in code-point order. Rows repeat as
    given. Uses nothing but the text.
    """

    def run(batches):
        p = parser(samples) if samples else None
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            lang, score, rate = ["und"] * len(texts), np.zeros(len(texts)), [None] * len(texts)
            if p and texts:
                tot = p.totals(texts)
                counts, letters = tot[:, :-1], tot[:, -1]
                best = counts.argmin(axis=1)
                gap = np.minimum((counts - counts.min(axis=1, keepdims=True)) * bits * np.log(2), 700)
                share = 1 / np.exp(-gap).sum(axis=1)
                for i in np.flatnonzero(letters > 0):
                    lang[i], score[i], rate[i] = p.names[best[i]], share[i], counts[i, best[i]] / letters[i]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), b.column("held_out"), pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(rate, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score", "phrases_per_letter"])

    rows = docs.select("doc_id", held_out("doc_id").alias("held_out"), "text")
    return rows.mapInArrow(tidy(run), "doc_id long, held_out boolean, lang_pred string, score double, phrases_per_letter double")


def language_report(docs: DataFrame) -> DataFrame:
    return identify(docs, fit(docs))


def keep_identified(docs: DataFrame, samples: tuple[tuple[str, str], ...]) -> DataFrame:
    """``docs`` without the rows that :func:`identify` rejects (``und``), ``lang`` filled in where it is null.

    Where nothing was learned (an unlabelled corpus), rows with a letter stay and ``lang`` is left as it is."""
    columns, names, at = docs.columns, docs.columns, docs.columns.index("text")
    lang_at = columns.index("lang") if "lang" in columns else None

    def run(batches):
        p = parser(samples) if samples else None
        for b in batches:
            texts = [t or "" for t in b.column(at).to_pylist()]
            if not texts:
                continue
            if not p:
                yield pa.RecordBatch.from_arrays(list(b.columns), names=names).filter(pa.array([bool(letter_line(t)) for t in texts]))
                continue
            tot = p.totals(texts)
            keep = pa.array(tot[:, -1] > 0)
            cols = list(b.columns)
            if lang_at is not None and cols[lang_at].null_count:
                best = [p.names[i] for i in tot[:, :-1].argmin(axis=1)]
                cols[lang_at] = pa.array([v if v is not None else g for v, g in zip(cols[lang_at].to_pylist(), best)], cols[lang_at].type)
            yield pa.RecordBatch.from_arrays(cols, names=names).filter(keep)

    return docs.mapInArrow(tidy(run), docs.schema)
