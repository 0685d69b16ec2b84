"""Token counts of whole texts by a two-tier map-side lookup.

A BPE model without any piece that has a word mark after another character never merges across the start of a word. A text then falls
into independent pre-tokens, each a run of spaces with what follows up to the next space, and its number of tokens is the sum over
them. Tier one is a broadcast table with the lengths of frequent pre-tokens, of bounded size, counted by the driver in the beginnings of the
first rows it gets; tier two is a cache in each Python worker, filled by encoding what the table lacks. Both only save work: results depend
on neither. Nothing is shuffled. Models whose pre-tokens aren't independent are given whole texts.

Cases: null text counts as empty, empty text has no token; texts of any length are cut at spaces only; rows that repeat are counted each;
an empty table gives an empty result; other columns of the input are ignored, whatever their names.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import batches_of

MARK = "▁"
_SPACED = re.compile(" +[^ ]*")


def pretokens(text: str) -> list[str]:
    """Pre-tokens of a text, each without the one space that begins it."""
    text = text.replace(MARK, " ")
    if not text:
        return []
    if "  " in text or text[0] == " ":
        return [x[1:] for x in _SPACED.findall(" " + text)]
    return text.split(" ")


#: Texts that models with other rules for spaces or characters split otherwise.
PROBES = ("a", " a", "a ", "  a  b ", "a\tb\n\nc", "\n", " \n ", "ﬁ Ａ ① é e\u0301", "x\u00a0y\u3000z", "<s> </s> <unk>", "1 23  456", "\u200bq\ufeff")


def splits_at_spaces(processor) -> bool:
    """Whether pre-tokens of this model are independent: by its pieces, and by counts of texts that models with other rules split otherwise."""
    if any(MARK in piece.lstrip(MARK) for piece in map(processor.id_to_piece, range(processor.get_piece_size()))):
        return False
    lengths = _Lengths(processor, {}, 1000)
    for text in PROBES:
        split = pretokens(text)
        lengths.learn(set(split))
        if sum(map(lengths.__getitem__, split)) != len(processor.encode(text)):
            return False
    return True


class _Lengths(dict):
    """Pre-token -> number of tokens. Batches add what they lack; over `most` entries, those added are forgotten; long ones after each batch."""

    LONG = 64

    def __init__(self, model, frequent: dict[str, int], most: int):
        super().__init__(frequent)
        self.frequent, self.most, self.model = frequent, most + len(frequent), model
        self.long: list[str] = []
        # a lone space becomes a mark by itself, which encode() can't be given alone: measure it before a line break
        self.frequent.setdefault("", len(self.model.encode("\n")) - _plain(self.model, "\n"))
        self[""] = self.frequent[""]

    def learn(self, tokens: set[str]) -> None:
        if len(self) > self.most:
            self.clear()
            self.update(self.frequent)
        else:
            for x in self.long:
                del self[x]
        missing = [x for x in tokens if x not in self]
        self.long = [x for x in missing if len(x) > self.LONG]
        if missing:
            for x, ids in zip(missing, self.model.encode(missing, num_threads=1)):
                self[x] = len(ids)


def _plain(model, text: str) -> int:
    """Tokens of a text that has no piece of its own: one for each byte."""
    return len(text.encode())


_worker: dict[tuple, _Lengths] = {}


def _lengths(proto: bytes, packed: tuple[str, bytes], most: int, key: str) -> _Lengths:
    if (key, most) not in _worker:
        import sentencepiece

        _worker.clear()
        names, sizes = packed
        model = sentencepiece.SentencePieceProcessor(model_proto=proto)
        _worker[key, most] = _Lengths(model, dict(zip(names.split(MARK), sizes)) if sizes else {}, most)
    return _worker[key, most]


def frequent_pretokens(docs: DataFrame, text_col: str, rows: int, most: int, chars: int = 4096) -> list[str]:
    """The most frequent short pre-tokens in the first `chars` characters of the first `rows` rows found, which the driver takes without a shuffle."""
    from collections import Counter

    seen: Counter[str] = Counter()
    for r in docs.select(F.substring(F.coalesce(F.col(text_col), F.lit("")), 1, chars).alias("text")).limit(rows).collect():
        seen.update(x for x in pretokens(r.text) if 0 < len(x) <= 32)
    return [x for x, _ in sorted(seen.items(), key=lambda x: (-x[1], x[0]))[:most]]


def count_tokens(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 4096, warm_rows: int = 2000, table_size: int = 32_768, cache_size: int = 200_000) -> DataFrame:
    """id_col, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit) for every row.

    model_path: a sentencepiece model, read on the driver and broadcast with the table of at most table_size frequent pre-tokens.
    """
    import hashlib

    import sentencepiece

    with open(model_path, "rb") as f:
        proto = f.read()
    model = sentencepiece.SentencePieceProcessor(model_proto=proto)
    whole = not splits_at_spaces(model)
    names = [] if whole else [x for x in frequent_pretokens(docs, text_col, warm_rows, table_size) if MARK not in x]
    sizes = [len(x) for x in model.encode(names, num_threads=1)] if names else []
    kept = [(x, n) for x, n in zip(names, sizes) if n < 256]
    key = hashlib.sha256(proto + repr(kept).encode()).hexdigest()
    shared = docs.sparkSession.sparkContext.broadcast((proto, (MARK.join(x for x, _ in kept), bytes(n for _, n in kept))))

    def count(batches):
        proto, packed = shared.value
        lengths = _lengths(proto, packed, cache_size, key)
        for batch in batches:
            totals = []
            for part in batches_of(batch, 256):
                texts = part.column(2).to_pylist()
                if whole:
                    totals += map(len, lengths.model.encode(texts, num_threads=1))
                    continue
                split = [pretokens(x) for x in texts]
                lengths.learn(set().union(*split))
                totals += [sum(map(lengths.__getitem__, x)) for x in split]
            n = pa.array(totals, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), n, pa.array([x > limit for x in totals], pa.bool_())], names=["id", "n_bytes", "n_tokens", "over_limit"])

    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("id"), F.octet_length(text).cast("long").alias("n_bytes"), text.alias("text"))
    kind = rows.schema["id"].dataType.simpleString()
    return rows.mapInArrow(count, f"id {kind}, n_bytes long, n_tokens long, over_limit boolean").withColumnRenamed("id", id_col)
