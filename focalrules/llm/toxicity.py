"""Toxicity of texts: a weighted lexicon, matched by one automaton after folding look-alikes.

Texts are folded (compatibility forms, lower case, no accents, look-alike letters of other scripts, and in tokens with letters the digits
and signs that stand for letters) into tokens joined by single spaces. The digit 1 stands for i or l: a text with such tokens has two
readings of the same length, and a place counts by the better of them. The lexicon has whole words and beginnings of words with weights,
log-odds of their rates among the words of toxic and clean texts, learned from a bounded sample of labelled texts; an exception phrase,
given or learned (two words that hold a term and are found in clean texts only), hides the terms inside it. A score is the logistic of the sum
of the weights of all matches over the square root of the number of tokens, calibrated on the same sample.

Cases: null and empty texts match nothing and get the score of no match; texts are used whole; ties are none, for matches are summed; rows
that repeat are scored each; without labels of both kinds the lexicon is empty and the score is the share of label 1; other columns are ignored.
"""

from __future__ import annotations

import json
import math
import re
import unicodedata
from collections import Counter

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import batches_of
from focalrules.llm.labelled import labelled_sample, remainder, within_bytes

# Letters of other scripts that look like Latin ones, and signs that stand for letters.
LOOKALIKES = str.maketrans(
    "аеорсухіјѕԁһӏԛԝвкмнтгьαβεικνορτυχωγℓıßøłđ",
    "aeopcyxijsdhlqwbkmhtrbabeiknoptuxwylisold",
)
SIGNS = str.maketrans("03457@$!", "oeastasi")
#: Phrases in which a term isn't meant, beside those learned.
EXCEPTIONS = ("trash can", "trash bin", "clown fish", "clown college", "idiot proof", "scum line", "pond scum", "net loser", "losers bracket")



def _folding() -> dict[int, str | None]:
    """Code point -> lower-case form without accents, by rule, for what isn't ASCII; combining marks go."""
    table: dict[int, str | None] = {}
    for code in (*range(0x80, 0xAC00), *range(0xF900, 0x10000), *range(0x1D400, 0x1D800)):
        plain = unicodedata.normalize("NFKD", chr(code))
        plain = "".join(x for x in plain if not unicodedata.combining(x)).lower().translate(LOOKALIKES)
        if plain != chr(code):
            table[code] = plain or None
    return table


_FOLDING: dict[int, str | None] = {}
_TOKEN = re.compile(r"[^\W_](?:[^\W_]|[@$!](?=[^\W_]))*|[@$](?:[^\W_]|[@$!](?=[^\W_]))+")
_SIGNED = re.compile(r"[013457@$!]")
_LETTER = re.compile(r"[^\W\d_]")


def fold(text: str) -> list[str]:
    """Folded tokens, the digit 1 in tokens with letters left as it is (see readings)."""
    if not text.isascii():
        if not _FOLDING:
            _FOLDING.update(_folding())
        text = text.translate(_FOLDING)
    tokens = _TOKEN.findall(text.lower())
    if _SIGNED.search(text):
        tokens = [x.translate(SIGNS) if not x.isalpha() and _SIGNED.search(x) and _LETTER.search(x) else x for x in tokens]
    return tokens


def readings(tokens: list[str]) -> tuple[str, ...]:
    """The text of the tokens between single spaces; two of them, of one length, where a 1 in a word may be i or l."""
    if not any("1" in x and not x.isdigit() for x in tokens):
        return (f" {' '.join(tokens)} ",)
    return tuple(f" {' '.join(x if x.isdigit() else x.replace('1', y) for x in tokens)} " for y in "il")


class Lexicon:
    """Terms " word " or " beginning" with weights, and exception phrases, in one Aho-Corasick automaton."""

    def __init__(self, terms: dict[str, float], exceptions=EXCEPTIONS, offset: float = 0.0, slope: float = 1.0):
        import ahocorasick

        self.terms, self.offset, self.slope = terms, offset, slope
        self.exceptions = tuple(exceptions)
        self.automaton = ahocorasick.Automaton()
        for term, weight in terms.items():
            self.automaton.add_word(term, (len(term), weight))
        for phrase in self.exceptions:
            key = readings(fold(phrase))[0]
            if key.strip():
                self.automaton.add_word(key, (len(key), None))
        if len(self.automaton):
            self.automaton.make_automaton()

    def matched(self, tokens: list[str]) -> float:
        """Sum of the weights of the matches that no exception phrase covers; a token counts once, by its heaviest term."""
        if not len(self.automaton):
            return 0.0
        hidden, found = [], {}
        for text in readings(tokens):
            for end, (size, weight) in self.automaton.iter(text):
                start = end - size + 1
                if weight is None:
                    hidden.append((start, end))
                else:
                    found[start] = max(weight, found.get(start, 0.0))
        if hidden and found:
            covered = set()
            for a, b in hidden:
                covered.update(range(a, b))
            found = {at: w for at, w in found.items() if at not in covered}
        return sum(found.values())

    def measure(self, tokens: list[str]) -> float:
        return self.matched(tokens) / math.sqrt(len(tokens)) if tokens else 0.0

    def score(self, text: str) -> float:
        return 1 / (1 + math.exp(-max(-35.0, min(35.0, self.offset + self.slope * self.measure(fold(text))))))

    def to_json(self) -> str:
        return json.dumps([self.terms, self.exceptions, self.offset, self.slope])

    @staticmethod
    def from_json(text: str) -> Lexicon:
        return Lexicon(*json.loads(text))


def learn_lexicon(texts: list[str], labels: list[int], support: float = 0.01, least: float = 2.0, z: float = 3.0, beginnings=range(4, 8), exceptions=EXCEPTIONS) -> Lexicon:
    """Words and beginnings of words that are in a share `support` of the toxic texts (3 at least), in more of them than of the clean ones by
    `z` standard errors of the log-odds, and whose log-odds among words is `least` or more.

    Log-odds are of rates among all words, so a word that long clean texts hold by chance may still be a term. A beginning is a term if it
    is more than one word, and words that it explains aren't.
    """
    toxic, clean = labels.count(1), labels.count(0)
    if not toxic or not clean:
        share = toxic / len(labels) if labels else 0.5
        return Lexicon({}, offset=0.0 if not labels else 6.0 if share else -6.0)
    known: dict[str, str] = {}
    folded = [[known.setdefault(x, x) for x in fold(text)] for text in texts]
    counts, documents = (Counter(), Counter()), (Counter(), Counter())
    for y in (1, 0):
        for tokens in (x for x, label in zip(folded, labels) if label == y):
            counts[y].update(tokens)
            documents[y].update({k for x in set(tokens) for k in _keys(x, beginnings) if y or k in documents[1]})
    totals = [sum(x.values()) for x in counts]
    enough = max(3, math.ceil(support * toxic))
    terms_of = {k for k, n in documents[1].items() if n >= enough and _stands_out(n, toxic, documents[0][k], clean, z)}
    rates: tuple[Counter, Counter] = (Counter(), Counter())
    for y in (0, 1):
        for x, n in counts[y].items():
            for k in _keys(x, beginnings):
                if k in terms_of:
                    rates[y][k] += n
    odds = {k: math.log((n + 0.5) / (totals[1] + 1)) - math.log((rates[0][k] + 0.5) / (totals[0] + 1)) for k, n in rates[1].items()}
    odds = {k: w for k, w in odds.items() if w >= least}
    leading: dict[str, int] = {}  # beginning -> occurrences of its most frequent word
    for x, n in counts[1].items():
        for k in _keys(x, beginnings):
            if k[-1] != " ":
                leading[k] = max(leading.get(k, 0), n)
    terms: dict[str, float] = {}
    for k in sorted(odds, key=lambda k: (len(k), k)):
        if any(k[:n] in terms and terms[k[:n]] + 0.5 >= odds[k] for n in range(2, len(k))):
            continue  # a shorter beginning has it
        if k[-1] != " " and rates[1][k] < 1.5 * leading[k]:
            continue  # one word makes up that beginning
        terms[k] = round(odds[k], 4)
    lexicon = Lexicon(terms, [*exceptions, *_learned_exceptions(terms, folded, labels, enough)])
    lexicon.offset, lexicon.slope = _calibrated([lexicon.measure(x) for x in folded], labels)
    return lexicon


def _keys(word: str, beginnings) -> list[str]:
    return [f" {word} "] * (len(word) > 2) + [f" {word[:n]}" for n in beginnings if len(word) > n]


def _stands_out(a: int, of_a: int, b: int, of_b: int, z: float) -> bool:
    odds = math.log((a + 0.5) / (of_a + 1)) - math.log((b + 0.5) / (of_b + 1))
    return odds >= z * math.sqrt(1 / (a + 0.5) + 1 / (b + 0.5))


def _learned_exceptions(terms: dict[str, float], folded: list[list[str]], labels: list[int], enough: int) -> list[str]:
    """Pairs of neighbouring words that hold a term, in at least `enough` clean texts and no toxic one."""
    words = {k.strip() for k in terms if k[-1] == " "}
    pairs: tuple[Counter, Counter] = (Counter(), Counter())
    for tokens, y in zip(folded, labels):
        pairs[y].update({(a, b) for a, b in zip(tokens, tokens[1:]) if a in words or b in words})
    return sorted(f"{a} {b}" for (a, b), n in pairs[0].items() if n >= enough and not pairs[1][a, b])


def _calibrated(xs: list[float], ys: list[int], ridge: float = 1e-3) -> tuple[float, float]:
    """Logistic regression in one variable by damped Newton steps."""
    import numpy as np

    x, y = np.column_stack([np.ones(len(xs)), xs]), np.array(ys, float)
    w = np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + ridge * np.eye(2), x.T @ (y - p) - ridge * w)
        w += np.clip(step, -2, 2)
        if abs(step).max() < 1e-6:
            break
    return float(w[0]), float(w[1])


def fit(sample: DataFrame, train_bytes: int = 48 << 20) -> Lexicon:
    """The lexicon learned in one task from (text, label) rows, of which as many are used as fit into train_bytes."""

    def train(batches):
        texts, labels = [], []
        for text, label in within_bytes(batches, train_bytes):
            texts.append(text)
            labels.append(label)
        yield pa.RecordBatch.from_arrays([pa.array([learn_lexicon(texts, labels).to_json()])], names=["model"])

    rows = sample.mapInArrow(train, "model string").collect()
    return Lexicon.from_json(rows[0].model) if rows else Lexicon({})


def score_toxicity(docs: DataFrame, lexicon: Lexicon, held_out: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id_col, held_out, score and predicted (score >= 0.5) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon.to_json())

    def run(batches):
        model = Lexicon.from_json(shared.value)
        for batch in batches:
            for part in batches_of(batch, 256):
                scores = [model.score(x) for x in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(scores, pa.float64()), pa.array([int(x >= 0.5) for x in scores], pa.int32())], names=["id", "held_out", "score", "predicted"])

    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), held_out.alias("held_out"))
    kind = rows.schema["id"].dataType.simpleString()
    return rows.mapInArrow(run, f"id {kind}, held_out boolean, score double, predicted int").withColumnRenamed("id", id_col)


def classify_toxicity(docs: DataFrame, labels: DataFrame, modulus: int = 5, held: int = 0, train_rows: int = 8000, label_col: str = "toxic", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Learn from labelled rows whose id's crc32 modulo `modulus` isn't `held`, at most train_rows of them (and 48 MB), and score all rows."""
    held_out = remainder(id_col, modulus) == held
    return score_toxicity(docs, fit(labelled_sample(docs, labels, label_col, held_out, train_rows, id_col, text_col)), held_out, id_col, text_col)
