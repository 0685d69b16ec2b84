"""Near-duplicate classes by order MinHash and banded alignment.

K-mers are runs of 2 words, labelled by their occurrence in the text. A sketch takes the `picks` k-mers of least hash under its own seed and
keeps them in the order they stand in the text, so equal sketches speak for few edits, not just for equal sets. Scattered edits break two runs
of words each but only one word, so every text, however long, has `by_word` sketches of twice as many single words too (the queries take 24, the
operator by itself none); texts of up to 40 words, and all that are short enough to be linked to one, have sketches of `picks` single words
besides. Exact copies are one node from the start. All texts with an equal sketch are candidates of each other, unless they are in one component
already, as classes are components: every member of a bucket is aligned with its least node; then, in buckets of up to `crowd` nodes, each
member with each of another component. The members of crowded buckets, linked or not, are filed under finer sketches as well; what hangs
together by crowded or finer buckets is a group, in which each member is compared with each of another component: blocks of members meet, and
pairs whose counts of words leave room for a link are aligned, unless their components are joined already (see _crowd_links). So no bucket is
cut: any two similar texts that share a sketch of either kind are in one class. Blocks of one component aren't compared, so a large component
costs its members times the strangers in its group; a group of n unlinked texts costs n * n / 2 comparisons of counts and n / `block` moves of
each text. Texts move compressed.
Two texts are linked if their word edit distance, aligned in a band, is at most 1 - similarity of the longer one. Classes are the connected
components, by propagating least labels over checkpointed tables.

Cases: null and empty texts are copies of each other; texts without words only equal themselves; texts of one word are one k-mer;
texts are used whole; rows that repeat are in one class; ids that are null never name a class unless it has no other; an empty table gives an
empty result; other columns pass through the pipeline's stage and are ignored by the query.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import batches_of
from focalrules.llm.common import checkpointed as _written

_WORD = re.compile(r"[^\W_]+")
_ASCII = bytes(i if chr(i).isalnum() and i < 128 else 32 for i in range(256))  # what is in no word becomes a space
SHORT = 40  # texts of up to so many words, and all that can be linked to them, have sketches of few single words as well
BINS, FOLD = 4096, 32  # counters of a text's words by hash, up to 255 each; so many are summed for a first look
BY_WORD = 24  # sketches of single words that the queries take for texts of any length
_DROP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"  # whether a query's shuffle files go when it ends
_MOST = np.uint64(2**64 - 1)
_M1, _M2, _M3 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)


def checkpointed(df: DataFrame) -> DataFrame:
    """Checkpointed; the shuffle files behind it go at once.

    Else they stay until the driver happens to collect its garbage, and dozens of small steps, each with a file for every task, add up. They go
    by shuffle id from all executors; nothing reads them again, for the plan is made here, runs once and its rows are in the checkpoint.
    """
    conf = df.sparkSession.conf
    before = conf.get(_DROP, None)
    conf.set(_DROP, "true")  # read when a plan is made
    try:
        return _written(df.select("*"))
    finally:
        conf.unset(_DROP) if before is None else conf.set(_DROP, before)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def _ranks(grams: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """A row of 64-bit values for each seed, different for different hashes: _mixed without its last step, which only changes lower bits."""
    x = (grams ^ (grams >> np.uint64(30)))[None, :] ^ (seeds ^ (seeds >> np.uint64(30)))[:, None]
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    return x


class _WordHashes(dict):
    """The hash of a word, as _hashed gives it for all words of a text."""

    def __missing__(self, word: str) -> int:
        if len(self) > 300_000:
            self.clear()
        self[word] = x = zlib.crc32(word.encode())
        return x


def labelled_grams(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of a text's runs of k words (of all words, if fewer), from the hashes of its words; repeated runs are labelled by their occurrence."""
    n = len(words)
    k = min(k, n)
    if not n:
        return np.zeros(0, np.uint64)
    grams = words[: n - k + 1].copy()
    for j in range(1, k):
        grams = grams * _M3 ^ words[j : n - k + 1 + j]
    grams = _mixed(grams)
    order = np.argsort(grams, kind="stable")
    ranked = grams[order]
    again = np.flatnonzero(ranked[1:] == ranked[:-1]) + 1
    if len(again):
        first = np.searchsorted(ranked, ranked[again])
        where = order[again]
        grams[where] = _mixed(grams[where] + (again - first).astype(np.uint64) * _M2)
    return grams


def sketch(words: np.ndarray, seeds: np.ndarray, k: int = 2, picks: int = 3) -> np.ndarray:
    """One 64-bit sketch for each seed from the hashes of a text's words."""
    if not len(words):
        return np.zeros(0, np.int64)
    grams = labelled_grams(words, k)
    if len(grams) > picks:
        values = _ranks(grams, seeds)
        rows, chosen = np.arange(len(seeds)), np.empty((len(seeds), picks), np.int64)
        for j in range(picks):  # a few passes for the least are faster than argpartition
            chosen[:, j] = values.argmin(axis=1)
            values[rows, chosen[:, j]] = _MOST
        chosen.sort(axis=1)
    else:
        chosen = np.broadcast_to(np.arange(len(grams)), (len(seeds), len(grams)))
    out = np.arange(len(seeds), dtype=np.uint64)  # sketches of different seeds never meet
    for j in range(chosen.shape[1]):
        out = _mixed(out * _M3 + grams[chosen[:, j]])
    return out.view(np.int64)


def banded_distance(a: list, b: list, most: int) -> int:
    """Edit distance if at most `most`, else most + 1: bit-parallel on a band of diagonals, common ends trimmed."""
    start, end_a, end_b = 0, len(a), len(b)
    while start < min(end_a, end_b) and a[start] == b[start]:
        start += 1
    while end_a > start and end_b > start and a[end_a - 1] == b[end_b - 1]:
        end_a, end_b = end_a - 1, end_b - 1
    a, b = a[start:end_a], b[start:end_b]
    if len(a) < len(b):
        a, b = b, a
    rows, columns = len(a), len(b)
    if rows - columns > most:
        return most + 1
    if not columns:
        return rows
    reach = min(most, rows)  # bit i of column j stands for row j + 1 - reach + i, i up to 2 * reach
    full, top = (1 << 2 * reach + 1) - 1, 1 << 2 * reach
    where: dict = {}
    for i, x in enumerate(a):
        where[x] = where.get(x, 0) | 1 << i
    up, down = full & ~((1 << reach) - 1), 0  # where a column's values rise or fall by one from the row before
    distance, edge = reach, top >> 1  # at the band's last row, which goes down with the band until it is a's last
    for j, x in enumerate(b):
        equal = where.get(x, 0)
        equal = (equal >> j - reach if j >= reach else equal << reach - j) & full
        same = ((((equal & up) + up) ^ up) | equal | down) & full  # no change along the diagonal
        right_up = (down | ~(same | up)) & full
        right_down = same & up
        if j < rows - reach:
            distance += not same & top
            if distance > 2 * reach + columns - rows:
                return most + 1
        else:
            distance += bool(right_up & edge) - bool(right_down & edge)
            edge >>= 1
        same >>= 1
        up, down = (right_down | ~(same | right_up)) & full, same & right_up
    return min(distance, most + 1)


def similarity(a: list[str], b: list[str], least: float = 0.8) -> float:
    """1 - word edit distance / words of the longer text, or 0.0 if that is under `least`."""
    longer = max(len(a), len(b))
    if not longer:
        return 1.0
    most = int((1 - least) * longer + 1e-9)
    if min(len(a), len(b)) < longer - most or sum((Counter(a) & Counter(b)).values()) < longer - most:
        return 0.0
    distance = banded_distance(a, b, most)
    return 1 - distance / longer if distance <= most else 0.0


def words_in(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def _hashed(text: str) -> np.ndarray:
    """Hashes of the words of words_in(text); worked out anew, for a table of so many words as texts have is slower."""
    lower = text.lower()
    words = (lower.encode().translate(_ASCII) if lower.isascii() else " ".join(_WORD.findall(lower)).encode()).split()
    return np.fromiter(map(zlib.crc32, words), np.uint64, len(words))


def _sketched(docs: DataFrame, sketches: int, k: int, picks: int, by_word: int, short: float) -> DataFrame:
    """doc_id, key (digest of the text), number of words and sketches of every row."""
    seeds, others = (_mixed(np.arange(start, n + start, dtype=np.uint64) * _M3) for start, n in ((1, sketches), (2001, by_word)))

    def run(batches):
        for batch in batches:
            for part in batches_of(batch, 256):
                out, sizes = [], []
                for text in part.column(2).to_pylist():
                    words = _hashed(text)
                    few = [sketch(words, seeds, 1, picks)] if len(words) <= short else []
                    out.append(np.concatenate([sketch(words, seeds, k, picks), sketch(words, others, 1, 2 * picks), *few]))
                    sizes.append(len(words))
                ends = np.cumsum([0, *map(len, out)]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(out) if out else np.zeros(0, np.int64)))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(sizes, pa.int32()), lists], names=["doc_id", "key", "words", "sketches"])

    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, key binary, words int, sketches array<long>")


def _close(x: str, y: str, least: float) -> Column:
    """Whether two numbers of words leave room for that similarity."""
    return (F.col(x) >= least * F.col(y) - 1e-9) & (F.col(y) >= least * F.col(x) - 1e-9)


def _linked(pairs: DataFrame, texts: DataFrame, least: float) -> DataFrame:
    """Those pairs (a, b) whose texts are similar. texts: key, packed."""
    side = lambda name: texts.select(F.col("key").alias(name), F.col("packed").alias(f"{name}_packed"))
    both = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "a_packed", "b_packed")

    def run(batches):
        last, split = None, []
        for batch in batches:
            for part in batches_of(batch, 256):
                keep = []
                for x, b, y in zip(part.column(2).to_pylist(), part.column(1).to_pylist(), part.column(3).to_pylist()):
                    if b != last:
                        last, split = b, words_in(_unpacked(y))
                    keep.append(similarity(words_in(_unpacked(x)), split, least) > 0)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a binary, b binary")


def _unpacked(packed: bytes) -> str:
    return zlib.decompress(packed).decode()


def _texts(keyed: DataFrame, keys: DataFrame) -> DataFrame:
    """key and packed (the compressed text, whole) for each of the keys."""

    def run(batches):
        for batch in batches:
            for part in batches_of(batch, 256):
                packed = [zlib.compress(x.encode(), 1) for x in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(packed, pa.binary())], names=["key", "packed"])

    packed = keyed.select("key", "text").mapInArrow(run, "key binary, packed binary")
    return packed.join(keys, "key", "left_semi").groupBy("key").agg(F.first("packed").alias("packed"))


def _across(filed: DataFrame, by: str, least: float) -> DataFrame:
    """Pairs (a > b) under one value of `by`, of different labels and of sizes that leave room for a link. filed: by, key, label, words; as many
    under a value as the caller allows, so that the pairs grow with the rows."""
    x = filed.select(by, *(F.col(c).alias(f"x_{c}") for c in ("key", "label", "words")))
    y = filed.select(by, *(F.col(c).alias(f"y_{c}") for c in ("key", "label", "words")))
    pairs = x.join(y, by).filter((F.col("x_key") > F.col("y_key")) & (F.col("x_label") != F.col("y_label")) & _close("x_words", "y_words", least))
    return pairs.select(F.col("x_key").alias("a"), F.col("y_key").alias("b")).distinct()


def _finer(texts: DataFrame, sketches: int) -> DataFrame:
    """key, label, words and value of the finer sketches for the texts (key, packed, label) of crowded buckets.

    They are filed again under finer sketches, of single words and with seeds of their own. Edits scattered over a text take fewer words
    than runs of words, and what many texts share is less often all that a sketch holds.
    """
    seeds = _mixed(np.arange(1001, sketches + 1001, dtype=np.uint64) * _M3)

    def run(batches):
        for batch in batches:
            for part in batches_of(batch, 256):
                words = [_hashed(_unpacked(x)) for x in part.column(2).to_pylist()]
                out = [np.unique(sketch(x, seeds, 1)) for x in words]
                sizes = list(map(len, out))
                at = pa.array(np.repeat(np.arange(len(out)), sizes))
                values = pa.array(np.concatenate(out) if out else np.zeros(0, np.int64))
                yield pa.RecordBatch.from_arrays([part.column(0).take(at), part.column(1).take(at), pa.array(np.repeat([len(x) for x in words], sizes).astype(np.int32)), values], names=["key", "label", "words", "value"])

    return checkpointed(texts.select("key", "label", "packed").mapInArrow(run, "key binary, label binary, words int, value long"))


class _Block:
    """Members of a group: keys, labels and packed texts by row, their numbers of words, counts and folded counts, and sums of the counts."""

    def __init__(self, keys: list, labels: list, packed: list):
        self.keys, self.labels, self.packed = keys, labels, packed
        self.words, self.counts = np.zeros(len(keys), np.int64), np.zeros((len(keys), BINS), np.uint8)
        for i, x in enumerate(packed):
            words = _hashed(_unpacked(x))
            self.words[i] = len(words)
            self.counts[i] = np.minimum(np.bincount((_mixed(words) % np.uint64(BINS)).astype(np.int64), minlength=BINS), 255)
        self.folded = self.counts.reshape(len(keys), BINS // FOLD, FOLD).sum(axis=2, dtype=np.int16)
        self.sums = self.counts.sum(axis=1, dtype=np.int64)

    def room(self, i: int, y: _Block, least: float) -> np.ndarray:
        """Rows of y (after i, in the own block) whose counts of words leave room for a link with row i.

        An edit takes away one word and adds one at most, so the distance is at least the larger of both surpluses; binning, clipping and
        folding only lower these.
        """
        ok = (y.words >= least * self.words[i] - 1e-9) & (self.words[i] >= least * y.words - 1e-9)
        if self is y:
            ok[: i + 1] = False
        at = np.flatnonzero(ok)
        for counts, own in ((y.folded, self.folded[i]), (y.counts, self.counts[i])):
            twice = np.abs(counts[at].astype(np.int16) - own).sum(axis=1, dtype=np.int64) + np.abs(y.sums[at] - self.sums[i])
            at = at[twice <= 2 * ((1 - least) * np.maximum(y.words[at], self.words[i]) + 1e-9).astype(np.int64)]
        return at


def _joined(x: _Block, y: _Block, least: float) -> list[tuple]:
    """Links between rows of two blocks (or in one) that join all labels which any of their links joins; pairs joined already aren't aligned."""
    of: dict = {}

    def root(label):
        while (above := of.get(label, label)) != label:
            of[label] = of.get(above, above)
            label = above
        return label

    links = []
    for i in range(len(x.keys)):
        words = None
        for j in x.room(i, y, least):
            if (p := root(x.labels[i])) != (q := root(y.labels[j])):
                words = words or words_in(_unpacked(x.packed[i]))
                if similarity(words, words_in(_unpacked(y.packed[j])), least) > 0:
                    of[p] = q
                    links.append((x.keys[i], y.keys[j]))
    return links


def _crowd_links(groups: DataFrame, texts: DataFrame, least: float, size: int) -> DataFrame:
    """Links (a > b) that join all labels which links within a group join. groups: key, group; texts: key, label, words, packed.

    Members are dealt into blocks of about `size` by number of words (a link spans two neighbouring steps at most) and, where one label has more
    than `size` of them, by label; blocks of one label aren't compared. Long texts make blocks smaller.
    """
    step = F.floor(F.log("words") / (1.0001 * max(math.log(1 / max(least, 1e-9)), 1e-3))).cast("int")
    filed = checkpointed(texts.select("key", "label", "words", step.alias("step")).join(groups, "key"))
    own = filed.groupBy("group", "step", "label").agg(F.count("*").alias("n"), F.sum("words").alias("length"))
    own = own.withColumn("own", F.when(F.col("n") > size, F.col("label")).otherwise(F.lit(b"")))
    parts = own.groupBy("group", "step", "own").agg(F.ceil(F.greatest(F.sum("n") / size, F.sum("length") / (1000 * size))).alias("parts"))
    block = ["group", "step", "own", "part"]
    dealt = filed.join(own.select("group", "step", "label", "own"), ["group", "step", "label"]).join(parts, ["group", "step", "own"])
    dealt = checkpointed(dealt.select("group", "step", "own", F.pmod(F.xxhash64("key"), "parts").alias("part"), "key"))
    blocks = dealt.select(*block).distinct()
    x, y = (blocks.select("group", F.struct(*block[1:]).alias(name)) for name in ("x", "y"))
    later = (F.col("x.step") + 1 == F.col("y.step")) | ((F.col("x.step") == F.col("y.step")) & (F.col("x") <= F.col("y")))
    meet = x.join(y, "group").filter(later & ((F.col("x.own") != F.col("y.own")) | (F.col("x.own") == F.lit(b""))))
    sides = meet.withColumn("side", F.explode(F.array_distinct(F.array("x", "y"))))
    sides = sides.select(F.struct("group", "x", "y").alias("pair"), (F.col("side") == F.col("x")).alias("first"), "group", *(F.col(f"side.{c}").alias(c) for c in block[1:]))
    members = dealt.join(texts.select("key", "label", "packed"), "key")
    members = sides.join(members, block).select("pair", "first", "key", "label", "packed")

    def compare(members):
        both = []
        for part in (True, False):
            rows = members.filter(pa.array([x == part for x in members.column("first").to_pylist()], pa.bool_()))
            if rows.num_rows:
                both.append(_Block(*(rows.column(c).to_pylist() for c in ("key", "label", "packed"))))
        links = _joined(both[0], both[-1], least)
        return pa.table({name: pa.array([f(link) for link in links], pa.binary()) for name, f in (("a", max), ("b", min))})

    return members.groupBy("pair").applyInArrow(compare, "a binary, b binary")


def _components(links: DataFrame) -> DataFrame:
    """key, label (least key of its component) for every key in the links (a > b); labels are propagated and jumped until none changes.

    First every key's links are replaced by one to its least partner and links from that to its others: no component changes, but the members
    of a group, each linked to all heads of its buckets, leave the same few links between the heads.
    """
    least = links.groupBy("a").agg(F.min("b").alias("low"))
    heads = links.join(least, "a").filter("b <> low").select(F.col("b").alias("a"), F.col("low").alias("b"))
    fewer = checkpointed(least.select("a", F.col("low").alias("b")).union(heads).distinct())
    ways = checkpointed(fewer.union(fewer.select(F.col("b").alias("a"), F.col("a").alias("b"))))
    labels = checkpointed(ways.groupBy(F.col("a").alias("key")).agg(F.least(F.min("b"), F.first("a")).alias("label")))
    while True:
        near = ways.join(labels.select(F.col("key").alias("b"), "label"), "b").groupBy(F.col("a").alias("key")).agg(F.min("label").alias("near"))
        closer = labels.join(near, "key").select("key", F.least("label", "near").alias("label"), F.col("label").alias("before"))
        jumped = closer.join(labels.select(F.col("key").alias("_key"), F.col("label").alias("_far")), F.col("label") == F.col("_key"), "left")
        after = checkpointed(jumped.select("key", F.least("label", F.coalesce("_far", "label")).alias("label"), "before"))
        labels = after.select("key", "label")
        if after.filter(F.col("label") != F.col("before")).isEmpty():
            return labels


def near_duplicates(docs: DataFrame, least: float = 0.8, sketches: int = 32, k: int = 2, picks: int = 3, crowd: int = 16, finer: int = 32, block: int = 1024, by_word: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, key (digest of the text), class_id (least doc_id of the class), class_key (that document's key), class_size for every row.

    least: word edit similarity of a link. sketches, k, picks: number of sketches, words of a k-mer, k-mers of a sketch. by_word: number of
    sketches of 2 * picks single words. crowd: buckets of up to so many nodes are aligned pair by pair; members of others have as many sketches
    more as `finer` says and are compared in blocks of about `block` members. These three only affect what it costs, but for the links that finer sketches add.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    keyed = docs.select(F.col(id_col).alias("doc_id"), F.unhex(F.md5(text)).alias("key"), text.alias("text"))
    rows = checkpointed(_sketched(keyed, sketches, k, picks, by_word, SHORT / max(least, 1e-9) + 1e-6))
    nodes = rows.groupBy("key").agg(F.min("doc_id").alias("least_id"), F.count("*").alias("rows"), F.max(F.struct("words", "sketches")).alias("s"))
    entries = nodes.select("key", "s.words", F.explode(F.array_distinct("s.sketches")).alias("value"))
    buckets = entries.groupBy("value").agg(F.min(F.struct("key", "words")).alias("head"), F.count("*").alias("n")).filter("n > 1")
    entries = checkpointed(entries.join(buckets.select("value", F.col("head.key").alias("head"), F.col("head.words").alias("head_words"), "n"), "value"))
    filed = entries.filter((F.col("key") != F.col("head")) & _close("words", "head_words", least)).select(F.col("key").alias("a"), F.col("head").alias("b"))
    texts = checkpointed(_texts(keyed, entries.select("key").distinct()))
    tried = checkpointed(filed.distinct())
    links = checkpointed(_linked(tried, texts, least))
    # Members of different components meet in every bucket, linked or not, each with each: in crowded buckets, and in those of finer sketches
    # that these members are filed under, by blocks.
    labels = checkpointed(_components(links))
    labelled = entries.select("value", "key", "words", "n").join(labels, "key", "left").withColumn("label", F.coalesce("label", "key"))
    several = labelled.groupBy("value").agg(F.min("label").alias("low"), F.max("label").alias("high")).filter("low <> high").select("value")
    mixed = checkpointed(labelled.join(several, "value", "left_semi"))
    pairs = _across(mixed.filter(F.col("n") <= crowd), "value", least)
    crowded = mixed.filter(F.col("n") > crowd)
    pairs = checkpointed(pairs.join(tried, ["a", "b"], "left_anti"))
    more = checkpointed(_linked(pairs, texts, least))
    if not crowded.isEmpty():
        again = checkpointed(texts.join(crowded.select("key", "label", "words").distinct(), "key"))
        buckets = crowded.select("value", "key").union(_finer(again, finer).select("value", "key"))
        heads = buckets.join(buckets.groupBy("value").agg(F.min("key").alias("head")), "value").filter("key <> head")
        groups = _components(checkpointed(heads.select(F.col("key").alias("a"), F.col("head").alias("b")).distinct()))
        more = more.union(checkpointed(_crowd_links(groups.withColumnRenamed("label", "group"), again, least, block)))
    labels = _components(labels.filter("key <> label").select(F.col("key").alias("a"), F.col("label").alias("b")).union(more))
    known = nodes.select("key", "least_id", "rows").join(labels, "key", "left").withColumn("label", F.coalesce("label", "key"))
    named = F.min(F.when(F.col("least_id").isNotNull(), F.struct("least_id", "key")))
    classes = known.groupBy("label").agg(named.alias("head"), F.min("key").alias("any"), F.sum("rows").cast("long").alias("class_size"))
    heads = known.join(classes, "label").select("key", F.col("head.least_id").alias("class_id"), F.coalesce("head.key", "any").alias("class_key"), "class_size")
    return rows.select("doc_id", "key").join(heads, "key").select("doc_id", "key", "class_id", "class_key", "class_size")


def duplicate_classes(docs: DataFrame) -> DataFrame:
    """doc_id, class_id, class_size of every document."""
    return near_duplicates(docs, by_word=BY_WORD).select("doc_id", "class_id", "class_size")


def without_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One document of each class, that of the least id, with all its columns."""
    found = near_duplicates(docs, by_word=BY_WORD, id_col=id_col, text_col=text_col)
    heads = found.filter(F.col("key") == F.col("class_key")).filter(F.col("doc_id").eqNullSafe(F.col("class_id")))
    heads = heads.groupBy("doc_id", "key").agg(F.count("*").alias("_rows")).withColumnsRenamed({"doc_id": "_head", "key": "_key"})
    key = F.unhex(F.md5(F.coalesce(docs[text_col], F.lit(""))))
    kept = docs.join(heads, docs[id_col].eqNullSafe(F.col("_head")) & (key == F.col("_key")))
    columns = [docs[c] for c in docs.columns]
    single = kept.filter("_rows = 1").select(*columns)
    return single.union(kept.filter("_rows > 1").dropDuplicates(["_head", "_key"]).select(*columns))
