"""Toxicity by a weighted lexicon: whole texts are folded, matched once with an Aho-Corasick automaton, exception
phrases taken out, hits set against length and calibrated.

Lexicon (words and stems), weights and exception phrases are learned from labelled rows that are not held out.
Evidence is counted in distinct surroundings, so a text that is repeated with small changes counts once."""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter, defaultdict
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import Memo, materialize, slices, table, tidy
from seqmine.llm.labelled import LABEL_ROWS, labelled_sample, one_per_copy

#: Letters of a stem; toxic words a stem has to stand for; evidence (G squared), weight (log odds) and
#: toxic surroundings that an entry needs; clean surroundings, and no toxic one, that make a phrase an exception.
STEMS, STEM_WORDS, EVIDENCE, LEAST_WEIGHT, LEAST_SEEN, EXCEPTION_ROWS = range(4, 10), 3, 30.0, 2.0, 3, 3
#: Words on either side that make a word's surroundings: a fixed phrase has many, a copied text the same ones.
AROUND = 4
# Look-alike letters, and digits and signs that stand for letters inside words.
HOMOGLYPHS = str.maketrans("аеорсухіјѕѵԁɡһкмтνοραετιкΑΒΕΗΙΚΜΝΟΡΤΧ", "aeopcyxijsvdghkmtvopaetikabehikmnoptx")
SUBSTITUTES = str.maketrans("0134578@$!|€", "oieastbasile")
_LETTERS = re.compile(r"[^\W\d_]+")
_REPEAT = re.compile(r"(.)\1{2,}")
#: Letters beyond Latin, which may be look-alikes.
_FOREIGN = re.compile("[\u0250-\uffff]")


def fold(word: str) -> list[str]:
    """Spellings of a raw word to match: its letters folded; with signs and digits read as letters and other
    marks dropped; and with stretched letters shortened."""
    w = word.lower()
    if not _FOREIGN.search(w):
        plain = w.rstrip(".,;:!?*#%&$|")
        if plain.isalpha() and not _REPEAT.search(plain):
            return [plain]
    w = w.translate(HOMOGLYPHS)
    parts = _LETTERS.findall(w)
    if len(parts) == 1 and len(parts[0]) == len(w):
        forms = parts
    else:
        forms = [*parts]
        inner = w.strip(".,;:!?\"'()[]{}*#%&|$+-=")
        if any(c.isalpha() for c in inner):
            forms.append("".join(_LETTERS.findall(inner.translate(SUBSTITUTES))))
        if len(parts) > 1:
            forms.append("".join(parts))
    forms += [_REPEAT.sub(r"\1", f) for f in forms if _REPEAT.search(f)]
    return list(dict.fromkeys(f for f in forms if f))


def _reading(word: str) -> tuple[str, str]:
    """(the word's letters as they stand, parts between spaces; its other spellings, each between line breaks)."""
    forms = fold(word)
    if len(forms) == 1:
        return forms[0], ""
    parts = _LETTERS.findall(word.lower().translate(HOMOGLYPHS))
    return " ".join(parts), "".join(f" {f} \n" for f in forms if f not in parts)


@dataclass
class Lexicon:
    """entries: ' stem' or ' word ' to weight. exceptions: phrases of folded words. link: logistic coefficients."""

    entries: dict[str, float]
    exceptions: tuple[str, ...] = ()
    link: tuple[float, ...] = (-4.0, 0.0, 0.0, 0.0)
    _machine: object = field(default=None, repr=False, compare=False)

    def __getstate__(self):
        return {"entries": self.entries, "exceptions": self.exceptions, "link": self.link}

    def __setstate__(self, state):
        self.__init__(**state)

    def ready(self) -> Lexicon:
        if self._machine is None:
            import ahocorasick

            machine = ahocorasick.Automaton()
            for e, w in self.entries.items():
                machine.add_word(e, (len(e), w))
            for phrase in self.exceptions:
                machine.add_word(f" {phrase} ", (len(phrase) + 2, None))
            if len(machine):
                machine.make_automaton()
            self._machine = machine
            self.readings = Memo(_reading, 200_000)
        return self

    def folded(self, text: str) -> tuple[str, int]:
        """(the text to scan, words): all words' letters in order, then other spellings of disguised words."""
        read = list(map(self.readings.__getitem__, text.split()))
        more = "".join([b for _, b in read if b])
        return f" {' '.join([a for a, _ in read if a])} \n{more}", len(read)

    def matches(self, scanned: str) -> list[tuple[int, int, float]]:
        """(place, length, weight): the longest entry at each word's beginning, none inside an exception phrase."""
        if not len(self._machine):
            return []
        best: dict[int, tuple[int, float]] = {}
        spared: list[tuple[int, int]] = []
        for end, (size, w) in self._machine.iter(scanned):
            at = end - size + 1
            if w is None:
                spared.append((at, end))
            elif size > best.get(at, (0, 0.0))[0]:
                best[at] = (size, w)
        return [(at, size, w) for at, (size, w) in sorted(best.items()) if not any(lo <= at < hi for lo, hi in spared)]

    def measure(self, text: str) -> tuple[float, int, int]:
        """(sum of weights, hits, words) of a whole text. A word that is repeated adds less each time."""
        scanned, words = self.folded(text)
        found = self.matches(scanned)
        times = Counter((scanned[at : scanned.find(" ", at + 1)], w) for at, _, w in found)
        return sum(w * (1 + math.log(n)) for (_, w), n in times.items()), len(found), words

    def score(self, measured: tuple[float, int, int]) -> float:
        a, *b = self.link
        z = a + sum(x * y for x, y in zip(b, features(*measured), strict=True))
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def features(total: float, hits: int, words: int) -> tuple[float, float, float]:
    """What the calibration sees: any hit, the sum of weights, and the sum set against length."""
    return (float(hits > 0), math.log1p(max(0.0, total)), math.log1p(1000 * max(0.0, total) / (words + 20)))


def _spellings(word: str) -> tuple[str, ...]:
    """Entries that a training word supports: itself, and its stems."""
    out = []
    for f in fold(word):
        out.append(f" {f} ")
        out += [f" {f[:n]}" for n in STEMS if n < len(f)]
    return tuple(dict.fromkeys(out))


def _count(sample: DataFrame) -> DataFrame:
    """Rows a possible entry occurs in, by label: (entry, toxic, clean); sums a task, then a partial aggregate."""

    def run(batches):
        of = Memo(_spellings, 200_000)
        counts: tuple[Counter, Counter] = (Counter(), Counter())
        for batch in slices(batches):
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                counts[y == 1].update({s for w in set(text.split()) for s in of[w]})
        keys = list(counts[0].keys() | counts[1].keys())
        for k in range(0, len(keys), 50_000):
            part = keys[k : k + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([counts[1][x] for x in part], pa.int64()), pa.array([counts[0][x] for x in part], pa.int64())], ["entry", "toxic", "clean"])

    return sample.select("text", "y").mapInArrow(tidy(run), "entry string, toxic long, clean long").groupBy("entry").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))


def _surroundings(sample: DataFrame, likely: frozenset[str]) -> DataFrame:
    """(word, toxic, clean): in how many different surroundings (``AROUND`` words on either side) folded words occur that
    are in ``likely`` or begin with a stem of it."""

    def run(batches):
        of = Memo(lambda w: tuple(f for f in fold(w) if f" {f} " in likely or any(f" {f[:n]}" in likely for n in STEMS if n < len(f))), 200_000)
        for batch in slices(batches):
            found = set()
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = text.split()
                for k, w in enumerate(words):
                    for form in of[w]:
                        around = " ".join([*words[max(0, k - AROUND) : k], "", *words[k + 1 : k + 1 + AROUND]])
                        found.add((form, int(y == 1), zlib.crc32(around.lower().encode())))
            cols = list(zip(*found, strict=True)) or [[]] * 3
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int64())], ["word", "y", "around"])

    seen = sample.select("text", "y").mapInArrow(tidy(run), "word string, y int, around long").distinct()
    return seen.groupBy("word").agg(F.sum("y").alias("toxic"), F.sum(1 - F.col("y")).alias("clean"))


def evidence(toxic: int, clean: int, n_toxic: int, n_clean: int) -> tuple[float, float]:
    """(G squared of the 2x2 table, log odds weight) of an entry."""
    n, both = n_toxic + n_clean, toxic + clean
    g = 0.0
    for seen, row, col in ((toxic, both, n_toxic), (clean, both, n_clean), (n_toxic - toxic, n - both, n_toxic), (n_clean - clean, n - both, n_clean)):
        if seen > 0:
            g += 2 * seen * math.log(seen * n / (row * col))
    return g, math.log((toxic + 0.5) / (n_toxic + 1) * (n_clean + 1) / (clean + 0.5))


def choose_entries(words: dict[str, tuple[int, int]], n_toxic: int, n_clean: int) -> dict[str, float]:
    """Lexicon from words' (toxic, clean) surroundings. Words come first. A stem needs several toxic words and
    is judged by those that are no entries, two at least; and it has to beat its extensions: no single longer stem and no single word
    may account for nearly all of it."""

    def weight(toxic: int, clean: int) -> float | None:
        g, w = evidence(toxic, clean, n_toxic, n_clean)
        return w if toxic >= LEAST_SEEN and g >= EVIDENCE and w >= LEAST_WEIGHT else None

    entries = {f" {x} ": w for x, (t, c) in words.items() if (w := weight(t, c)) is not None}
    under: dict[str, list[int]] = defaultdict(lambda: [0, 0, 0, 0])
    toxic_words: Counter = Counter()
    for x, (t, c) in words.items():
        for n in STEMS:
            if n < len(x):
                toxic_words[x[:n]] += t > 0
                if f" {x} " not in entries:
                    u = under[x[:n]]
                    u[0], u[1], u[2], u[3] = u[0] + t, u[1] + c, u[2] + (t > 0), max(u[3], t)
    stems: dict[str, float] = {}
    for s in sorted(under, key=len):
        t, c, n_words, most = under[s]
        w = weight(t, c)
        if w is None or n_words < 2 or toxic_words[s] < STEM_WORDS or most >= 0.9 * t or any(s[:n] in stems for n in STEMS if n < len(s)):
            continue
        if any(u[0] >= 0.9 * t for x, u in under.items() if len(x) > len(s) and x.startswith(s)):
            continue
        stems[s] = w
    kept = {e: w for e, w in entries.items() if not any(stems.get(e[1 : 1 + n], -9.0) >= w - 0.5 for n in STEMS)}
    return kept | {f" {s}": w for s, w in stems.items()}


def _exceptions(sample: DataFrame, lexicon: Lexicon) -> tuple[str, ...]:
    """Two-word phrases around a hit that clean rows use in several surroundings and toxic ones never."""

    def run(batches):
        lex = lexicon.ready()
        for batch in slices(batches):
            out = []
            for text, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                scanned, _ = lex.folded(text)
                for at, _, _ in lex.matches(scanned):
                    end = scanned.find(" ", at + 1)
                    word, before, after = scanned[at + 1 : end], scanned[max(0, at - 80) : at].split(" "), scanned[end + 1 : end + 80].split(" ")
                    around = zlib.crc32(" ".join([*before[-2:], *after[:2]]).encode())
                    out += [(p, int(y == 1), around) for p in (f"{before[-1]} {word}", f"{word} {after[0]}") if p.replace(" ", "").isalpha() and " " in p.strip()]
            cols = list(zip(*out, strict=True)) or [[]] * 3
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int64())], ["phrase", "y", "around"])

    seen = sample.select("text", "y").mapInArrow(tidy(run), "phrase string, y int, around long").distinct().groupBy("phrase").agg(F.sum("y").alias("toxic"), F.count("*").alias("rows"))
    return tuple(sorted(r["phrase"] for r in seen.where((F.col("toxic") == 0) & (F.col("rows") >= EXCEPTION_ROWS)).collect()))


def _fit_link(x: np.ndarray, y: np.ndarray) -> tuple[float, ...]:
    """Logistic coefficients by Newton's method with a small ridge."""
    x = np.hstack([np.ones((len(x), 1)), x])
    b = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 0.05 * np.eye(len(b)), x.T @ (y - p) - 0.05 * b)
        b += np.clip(step, -5, 5)
        if abs(step).max() < 1e-6:
            break
    return tuple(float(v) for v in b)


def _likely(n_toxic: int, n_clean: int):
    """The test of ``evidence`` by rows as a Column condition, so that only likely entries reach the driver."""
    t, c, n = F.col("toxic"), F.col("clean"), n_toxic + n_clean
    part = lambda seen, row, col: F.when(seen > 0, 2 * seen * F.log(seen * n / (row * col))).otherwise(0.0)
    g = part(t, t + c, F.lit(n_toxic)) + part(c, t + c, F.lit(n_clean)) + part(n_toxic - t, n - t - c, F.lit(n_toxic)) + part(n_clean - c, n - t - c, F.lit(n_clean))
    return (t >= LEAST_SEEN) & (g >= EVIDENCE) & (F.log((t + 0.5) / (n_toxic + 1) * (n_clean + 1) / (c + 0.5)) >= LEAST_WEIGHT / 2)


def fit(docs: DataFrame, labels: DataFrame, limit: int = LABEL_ROWS) -> Lexicon:
    """Learn entries, weights, exceptions and calibration from at most ``limit`` labelled rows outside the held-out
    fold. Without labels of both kinds (an empty table has none) the lexicon is empty and every score is low. What
    reaches the driver are words of those rows that pass the test of evidence, all of them."""
    held_in = F.crc32(F.col("doc_id").cast("string")) % 5 != 0
    sample = materialize(one_per_copy(labelled_sample(docs, labels, "toxic", held_in, limit)), "toxicity-sample")
    n = {r["y"]: r["count"] for r in sample.groupBy((F.col("y") == 1).cast("int").alias("y")).count().collect()}
    if not n.get(0) or not n.get(1):
        return Lexicon({})
    likely = frozenset(r["entry"] for r in _count(sample).where(_likely(n[1], n[0])).select("entry").collect())
    sizes = {r["y"]: r["n"] for r in sample.groupBy((F.col("y") == 1).cast("int").alias("y")).agg(F.sum(F.size(F.split("text", " "))).alias("n")).collect()}
    words = {r["word"]: (r["toxic"], r["clean"]) for r in _surroundings(sample, likely).collect()}
    lexicon = Lexicon(choose_entries(words, sizes[1], sizes[0]))
    lexicon.exceptions = _exceptions(sample, lexicon)
    lexicon = Lexicon(lexicon.entries, lexicon.exceptions)

    def measured(batches):
        lex = lexicon.ready()
        for batch in slices(batches):
            made = [features(*lex.measure(t)) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([m[k] for m in made], pa.float64()) for k in range(3)] + [batch.column(1)], ["a", "b", "c", "y"])

    rows = sample.select("text", "y").mapInArrow(tidy(measured), "a double, b double, c double, y int").collect()  # at most `limit` rows
    x = np.array([[r["a"], r["b"], r["c"]] for r in rows])
    lexicon.link = _fit_link(x, np.array([float(r["y"] == 1) for r in rows]))
    return lexicon


SCORED = "doc_id long, held_out boolean, score double, predicted int, hits long, words long"


def score_documents(docs: DataFrame, lexicon: Lexicon) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted, hits, words over its whole text (null: empty). Null ids are not
    held out; rows that repeat are scored alike; other columns are not read; an empty table gives no rows."""

    def run(batches):
        lex = lexicon.ready()
        for batch in slices(batches, 1_000):
            ids, texts = batch.column(0).to_pylist(), [t or "" for t in batch.column(1).to_pylist()]
            sizes = [lex.measure(t) for t in texts]
            scores = [lex.score(m) for m in sizes]
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array([i is not None and zlib.crc32(str(i).encode()) % 5 == 0 for i in ids], pa.bool_()), pa.array(scores, pa.float64()), pa.array([int(s >= 0.5) for s in scores], pa.int32()), pa.array([s[1] for s in sizes], pa.int64()), pa.array([s[2] for s in sizes], pa.int64())],
                ["doc_id", "held_out", "score", "predicted", "hits", "words"],
            )

    return docs.select("doc_id", "text").mapInArrow(tidy(run), SCORED)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score_documents(docs, fit(docs, table(spark, sf_dir, "labels")))
