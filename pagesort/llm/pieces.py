"""SentencePiece encoding and decoding over a relational lattice.

Texts are split where no piece can reach across (before a space mark, around line ends); each different word's lattice is relational:
substrings of bounded length are exploded, joined with the piece table on equality, and grouped by word. A fold over the grouped edges
with Spark's ``aggregate`` gives the word's segmentation. For unigram tables the fold is Viterbi. A byte-pair table has merge
priorities, not likelihoods, and Viterbi over them does not give its segmentation; for such tables the fold takes the lattice's edges by
priority and applies each that joins two neighbours, which is the library's merge order.

For byte-pair tables, words are also cut between two characters that stand together in no piece: no merge can join them, so that the
parts are words of their own.

Every different word of all texts goes that way, once; words of more than ``FOLD_CHARS`` characters, whose folds over arrays would cost
their square, are merged with a heap (or by the same Viterbi) in a worker. Texts become chunks: the different words of a chunk, and each
text as numbers of these words. A word goes through the lattice once for each ``SLICE`` chunks, with the list of its places in them,
chunks are put together again, and each text's ids are strung from its words' ids. Neither words nor ids ever reach the driver. Texts
that are a plain scan are cut twice, first for the words and then for the numbers, so that the numbers are written once, by the shuffle.

Defined results: a null text has no ids; an empty one none either; characters outside the table become byte pieces; decoding ids gives
the text back, unless it holds the space mark U+2581 itself. Input columns named like a result give way to it.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, BooleanType, IntegerType, LongType, StringType, StructField, StructType

from ..sources.tables import shared_folder
from .common import fence, ship, small_batches
from .tokens import portions

ship(__name__)

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
#: Words longer than this aren't folded in the lattice; the boundaries of shorter ones are bits of a long.
FOLD_CHARS = 62
#: Bytes of text in a chunk (a longer text is a chunk of its own), and words in a partition of the lattice.
CHUNK_BYTES, LATTICE_WORDS = 64 << 20, 20_000
#: Characters of a text that are looked at together when it is cut.
SPLIT_CHARS = 1 << 20
#: Chunks whose words are gathered together: a word's list of places is no longer than that.
SLICE = 1_024


@dataclass(frozen=True)
class Pieces:
    """A piece table: rows (piece, id, score), the id of byte 0, and the kind of model."""

    rows: tuple[tuple[str, int, float], ...]
    byte0: int | None
    kind: str = "bpe"
    unknown: int = 0

    @property
    def longest(self) -> int:
        return max((len(p) for p, _, _ in self.rows), default=1)

    @property
    def packed(self) -> str:
        """The type of packed ids."""
        return "<u2" if max([self.unknown, (self.byte0 or 0) + 255, *(i for _, i, _ in self.rows)]) < 1 << 16 else "<u4"

    @property
    def lowest(self) -> float:
        """The score of a character outside the table."""
        return float(min((s for _, _, s in self.rows), default=0.0) - 10)

    @property
    def pattern(self) -> str:
        """Words that the table allows to be encoded apart from one another."""
        if any(MARK in p.lstrip(MARK) for p, _, _ in self.rows):
            raise ValueError("pieces reach across spaces")
        if any("\n" in p and p != "\n" for p, _, _ in self.rows):
            return f"{MARK}+[^{MARK}]*|[^{MARK}]+"
        return f"\n|{MARK}+[^{MARK}\n]*|[^{MARK}\n]+"

    @property
    def joined(self) -> frozenset[str] | None:
        """The pairs of characters that stand together in a piece, for byte-pair tables."""
        return frozenset(p[i : i + 2] for p, _, _ in self.rows for i in range(len(p) - 1)) if self.kind == "bpe" else None

    @classmethod
    def load(cls, path: str = MODEL) -> Pieces:
        import sentencepiece

        m = sentencepiece.SentencePieceProcessor(model_file=path)
        rows = [(m.id_to_piece(i), i, m.get_score(i)) for i in range(m.get_piece_size()) if not (m.is_byte(i) or m.is_control(i) or m.is_unknown(i) or m.is_unused(i))]
        byte0 = m.piece_to_id("<0x00>")
        return cls(tuple(rows), byte0 if m.is_byte(byte0) else None)


def normal(text: Column) -> Column:
    return F.when(text == "", F.lit("")).otherwise(F.concat(F.lit(MARK), F.replace(text, F.lit(" "), F.lit(MARK))))


def lattice(words: DataFrame, pieces: Pieces) -> DataFrame:
    """``words`` (column word, all different, with any columns of theirs) and ``edges``: array of (s, e, id, score), by rank, then place.

    Edges of byte-pair tables have no score, and are grouped and sorted as longs: 27 bits of rank, 6 of each end, 24 of the id.

    Rows that agree in ``word`` and ``slice``, if there is one, must lie in one partition: explosion, join and grouping keep them
    there, so that nothing is shuffled. Words of more than ``FOLD_CHARS`` characters have no edges.
    """
    spark = words.sparkSession
    order = sorted(pieces.rows, key=lambda r: (-r[2], r[1]))
    if pieces.kind == "bpe" and max([0, *(i for _, i, _ in order)]) >> 24:
        raise ValueError("ids of more than 24 bits")
    # as many rows as the table has pieces; the empty one carries a word's other columns, and keeps words that hold no piece
    table = F.broadcast(spark.createDataFrame([("", -1, -1, 0.0, -1), *((p, k, i, float(s), (k << 36) + i) for k, (p, i, s) in enumerate(order))], "piece string, rank int, id int, score double, edge long"))
    n = F.length("word")
    keys = [c for c in ("word", "slice") if c in words.columns]
    other = [c for c in words.columns if c not in keys]
    last = F.when(n <= FOLD_CHARS, n - 1).otherwise(0)
    starts = words.select(*keys, *other, F.posexplode(F.transform(F.sequence(F.lit(0), last), lambda s: F.when(n <= FOLD_CHARS, F.least(F.lit(pieces.longest), n - s)).otherwise(0))).alias("s", "most"))
    subs = starts.select(*keys, "s", F.explode(F.sequence(F.when(F.col("s") == 0, 0).otherwise(1), F.col("most"))).alias("l"), *other)
    subs = subs.select(*keys, "s", (F.col("s") + F.col("l")).alias("e"), F.substring("word", F.col("s") + 1, F.col("l")).alias("piece"), *(F.when(F.col("l") == 0, F.col(c)).alias(c) for c in other))
    edge = F.col("edge") + F.col("s").cast("long") * (1 << 30) + F.col("e").cast("long") * (1 << 24) if pieces.kind == "bpe" else F.struct("rank", "s", "e", "id", "score")
    edges = subs.join(table, "piece").groupBy(*keys).agg(F.sort_array(F.collect_list(edge)).alias("__edges"), *(F.first(c, True).alias(c) for c in other))

    def named(x):
        if pieces.kind != "bpe":
            return F.struct(x["s"].alias("s"), x["e"].alias("e"), x["id"].alias("id"), x["score"].alias("score"))
        low = F.lit(63).cast("long")
        return F.struct(F.shiftright(x, 30).bitwiseAND(low).cast("int").alias("s"), F.shiftright(x, 24).bitwiseAND(low).cast("int").alias("e"), x.bitwiseAND(F.lit((1 << 24) - 1).cast("long")).cast("int").alias("id"))

    return fence(edges, edges=F.transform(F.slice("__edges", F.lit(2), F.size("__edges")), named)).drop("__edges")


def _bytes(word: Column, s: Column, e: Column, pieces: Pieces) -> Column:
    if pieces.byte0 is None:
        return F.array(F.lit(pieces.unknown))
    h = F.hex(F.encode(F.substring(word, s + 1, e - s), "utf-8"))
    return F.transform(F.sequence(F.lit(1), F.length(h), F.lit(2)), lambda i: F.conv(F.substring(h, i, F.lit(2)), 16, 10).cast("int") + pieces.byte0)


def _ids(cuts: Column, pieces: Pieces) -> Column:
    """Ids of the stretches between cuts."""
    spans = F.transform(F.slice(cuts, F.lit(1), F.size(cuts) - 1), lambda s, i: F.struct(s.alias("s"), F.get(cuts, i + 1).alias("e")))

    def of(x):
        hit = F.filter(F.col("edges"), lambda y: (y["s"] == x["s"]) & (y["e"] == x["e"]))
        return F.when(F.size(hit) > 0, F.array(F.get(hit, F.lit(0))["id"])).otherwise(_bytes(F.col("word"), x["s"], x["e"], pieces))

    return F.flatten(F.transform(spans, of))


def _between(bits: Column, s: Column, e: Column) -> Column:
    """The boundaries strictly between s and e, as bits."""
    ones = F.call_function("shiftleft", F.lit(1).cast("long"), (e - s - 1).cast("int")) - 1
    return bits.bitwiseAND(F.call_function("shiftleft", ones, (s + 1).cast("int")))


def _is_cut(bits: Column, at: Column) -> Column:
    return F.call_function("shiftright", bits, at.cast("int")).bitwiseAND(F.lit(1).cast("long")) == 1


def segment(words: DataFrame, pieces: Pieces) -> DataFrame:
    """``words`` with ``ids``, the fold over each word's lattice; null for words of more than ``FOLD_CHARS`` characters."""
    other = [F.col(c) for c in words.columns if c != "word"]
    fits = F.length("word") <= FOLD_CHARS
    lat = lattice(words, pieces)
    n = F.length("word")
    if pieces.kind == "bpe":
        # boundaries are bits: an edge applies if both its ends are boundaries and one stands between
        def merge(b, x):
            inner = _between(b, x["s"], x["e"])
            return F.when((x["e"] - x["s"] > 1) & (F.bit_count(inner) == 1) & _is_cut(b, x["s"]) & _is_cut(b, x["e"]), b.bitwiseXOR(inner)).otherwise(b)

        high = F.call_function("shiftleft", F.lit(1).cast("long"), n)
        every = high - 1 + high  # all bits of a long but its sign for the longest words
        lat = fence(lat, __bits=F.when(fits, F.aggregate("edges", every, merge)))
        bits = F.col("__bits")
        last = F.filter("edges", lambda x: _is_cut(bits, x["s"]) & _is_cut(bits, x["e"]) & (_between(bits, x["s"], x["e"]) == 0))
        lat = fence(lat, __last=F.sort_array(F.transform(last, lambda x: F.struct(x["s"].alias("s"), x["id"].alias("id")))))
        cuts = F.filter(F.sequence(F.lit(0), n), lambda i: _is_cut(bits, i))
        ids = F.when(F.size("__last") == F.bit_count(bits) - 1, F.transform("__last", lambda x: x["id"])).otherwise(_ids(cuts, pieces))
        return lat.select("word", *other, F.when(fits, ids).alias("ids"))
    low = pieces.lowest
    state = F.array(F.struct(F.lit(0.0).alias("w"), F.lit(0).alias("s")))

    def best(b, e):
        alone = F.struct((F.element_at(b, -1)["w"] + low).alias("w"), (e - 1).alias("s"))
        into = F.transform(F.filter(F.col("edges"), lambda x: x["e"] == e), lambda x: F.struct((F.get(b, x["s"])["w"] + x["score"]).alias("w"), x["s"].alias("s")))
        return F.concat(b, F.array(F.array_max(F.concat(F.array(alone), into))))

    lat = fence(lat, __b=F.when(fits, F.aggregate(F.sequence(F.lit(1), n), state, best)))
    back = F.aggregate(F.sequence(F.lit(1), n), F.array(n), lambda c, _: F.when(F.get(c, F.lit(0)) > 0, F.concat(F.array(F.get(F.col("__b"), F.get(c, F.lit(0)))["s"]), c)).otherwise(c))
    lat = fence(lat, __cuts=back)
    return lat.select("word", *other, F.when(fits, _ids(F.col("__cuts"), pieces)).alias("ids"))


def viterbi_word(word: str, score: dict[str, float], ident: dict[str, int], low: float, longest: int, byte0: int | None, unknown: int = 0) -> list[int]:
    """The best segmentation of one word, as the fold finds it; ties go to the longer last piece's later start."""
    best: list[tuple[float, int]] = [(0.0, 0)]
    for e in range(1, len(word) + 1):
        ways = [(best[e - 1][0] + low, e - 1)]
        ways += [(best[s][0] + score[word[s:e]], s) for s in range(max(0, e - longest), e) if word[s:e] in score]
        best.append(max(ways))
    cuts, at = [], len(word)
    while at:
        cuts.append((best[at][1], at))
        at = best[at][1]
    out: list[int] = []
    for s, e in reversed(cuts):
        t = ident.get(word[s:e])
        out += [t] if t is not None else [unknown] if byte0 is None else [byte0 + b for b in word[s:e].encode("utf-8", "surrogatepass")]
    return out


def segmentations(words: DataFrame, pieces: Pieces) -> DataFrame:
    """(chunk, data, at, size, fine): ids of the places of the words (word, slice, places), a row for each chunk of a batch.

    ``data`` has the ids of all words of the row, as numbers of two bytes, or four where the table needs them; ``at`` the words'
    numbers, ``size`` how many ids each has, and ``fine`` whether its pieces spell it again.
    """
    order = sorted(pieces.rows, key=lambda r: (-r[2], r[1]))
    shared = words.sparkSession.sparkContext.broadcast((order, pieces.byte0, pieces.unknown, pieces.kind, pieces.lowest, pieces.longest, pieces.packed))  # the piece table

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, byte0, unknown, kind, low, longest, packed = shared.value
        rank, ident = {p: k for k, (p, _, _) in enumerate(order)}, {p: i for p, i, _ in order}
        score, piece = {p: x for p, _, x in order}, {i: p for p, i, _ in order}

        def alone(word):
            return merge_word(word, rank, ident, byte0, unknown) if kind == "bpe" else viterbi_word(word, score, ident, low, longest, byte0, unknown)

        kinds = [pa.int64(), *[pa.binary()] * 4]
        for b in batches:
            spelt, places = b.column(0).to_pylist(), b.column(1)
            got = [alone(w) if x is None else x for w, x in zip(spelt, b.column(2).to_pylist(), strict=True)]
            fine = []
            for w, x in zip(spelt, got, strict=True):
                names = list(map(piece.get, x))
                if None not in names:
                    fine.append("".join(names) == w)
                else:
                    raw = b"".join(p.encode() if p is not None else bytes([i - byte0]) if byte0 is not None and 0 <= i - byte0 < 256 else b"?" for i, p in zip(x, names, strict=True))
                    fine.append(raw == w.encode("utf-8", "surrogatepass"))
            times = places.value_lengths().to_numpy(zero_copy_only=False)
            flat = places.flatten()
            chunk, at = (pa.compute.struct_field(flat, [i]).to_numpy(zero_copy_only=False) for i in (0, 1))
            of, good = np.repeat(np.arange(len(spelt)), times), np.array(fine, dtype=bool)
            raw, sizes = [np.array(x, dtype=packed).tobytes() for x in got], np.fromiter(map(len, got), dtype="<u4", count=len(got))
            by = np.lexsort((at, chunk))
            rows = []
            for some in np.split(by, np.flatnonzero(np.diff(chunk[by])) + 1) if len(by) else ():
                w = of[some]
                rows.append((int(chunk[some[0]]), b"".join([raw[k] for k in w]), _packed(np.diff(at[some], prepend=0).astype("<u4")), _packed(sizes[w]), np.packbits(good[w]).tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), kinds, strict=True)] if rows else [pa.array([], t) for t in kinds], names=["chunk", "data", "at", "size", "fine"])

    return segment(words, pieces).select("word", "places", "ids").mapInArrow(finish, "chunk long, data binary, at binary, size binary, fine binary")


def merge_word(word: str, rank: dict[str, int], ident: dict[str, int], byte0: int | None, unknown: int = 0) -> list[int]:
    """The merges of one word in the library's order, for long words; with a heap."""
    n = len(word)
    if n <= FOLD_CHARS:
        none = len(rank) + 1
        parts = list(word)
        at = [rank.get(a + b, none) for a, b in zip(parts, parts[1:])]  # noqa: B905
        while at:
            best = min(at)
            if best == none:
                break
            i = at.index(best)
            parts[i] += parts.pop(i + 1)
            del at[i]
            if i:
                at[i - 1] = rank.get(parts[i - 1] + parts[i], none)
            if i < len(at):
                at[i] = rank.get(parts[i] + parts[i + 1], none)
        got = [ident.get(s) for s in parts]
        if None not in got:
            return got
        return [x for s, t in zip(parts, got, strict=True) for x in ([t] if t is not None else [unknown] if byte0 is None else [byte0 + b for b in s.encode("utf-8", "surrogatepass")])]
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    end = list(range(1, n + 1))
    heap = [(r, i, i + 1, i + 2) for i in range(n - 1) if (r := rank.get(word[i : i + 2])) is not None]
    heapq.heapify(heap)
    alive = [True] * n
    while heap:
        _, i, j, e = heapq.heappop(heap)
        if not alive[i] or after[i] != j or j >= n or not alive[j] or end[j] != e:
            continue
        alive[j] = False
        end[i], after[i] = e, after[j]
        k = after[i]
        if k < n:
            before[k] = i
            r = rank.get(word[i : end[k]])
            if r is not None:
                heapq.heappush(heap, (r, i, k, end[k]))
        p = before[i]
        if p >= 0:
            r = rank.get(word[p : end[i]])
            if r is not None:
                heapq.heappush(heap, (r, p, i, end[i]))
    out: list[int] = []
    i = 0
    while i < n:
        s = word[i : end[i]]
        t = ident.get(s)
        if t is not None:
            out.append(t)
        elif byte0 is None:
            out.append(unknown)
        else:
            out += [byte0 + b for b in s.encode("utf-8", "surrogatepass")]
        i = after[i]
    return out


def decode_ids(ids, piece: dict[int, str], byte0: int | None) -> str:
    out = []
    for i in ids:
        p = piece.get(i)
        out.append(p.encode("utf-8", "surrogatepass") if p is not None else bytes([i - byte0]) if byte0 is not None and 0 <= i - byte0 < 256 else b"")
    s = b"".join(out).decode("utf-8", "replace").replace(MARK, " ")
    return s[1:] if s.startswith(" ") else s


RESULTS = ("n_tokens", "n_byte_tokens", "round_trip", "ids_sha256", "ids")


def _cutter(pattern: str, joined: frozenset[str] | None):
    """Cuts texts into words: by the pattern, or between any two characters that aren't ``joined``, which holds the pattern's cuts too.

    Of a list of texts it gives the different words in the order in which they come up, with blanks for the marks of a byte-pair
    table; the words of all texts as numbers of these; and how many words each text has. No word becomes a Python string there.
    """
    if joined is None:
        find = re.compile(pattern).findall
    else:
        letters = sorted({c for pair in joined for c in pair})
        side = len(letters) + 1
        place = np.zeros(0x110000, dtype=np.int32 if side * side < 1 << 31 else np.int64)
        place[[ord(c) for c in letters]] = np.arange(1, side)
        apart = np.ones(side * side, dtype=bool)
        for a, b in joined:
            apart[place[ord(a)] * side + place[ord(b)]] = False
        place[ord(" ")] = place[ord(MARK)]

    def by_pattern(texts: list[str | None]) -> tuple[pa.Array, np.ndarray]:
        found = [find(MARK + t.replace(" ", MARK)) if t else [] for t in texts]
        return pa.array([w for x in found for w in x], pa.large_string()), np.fromiter(map(len, found), dtype=np.int64, count=len(found))

    def by_pairs(texts: list[str | None]) -> tuple[pa.Array, np.ndarray]:
        text = "".join([" " + t for t in texts if t]).replace(MARK, " ")
        firsts = np.cumsum([0, *(len(t) + 1 if t else 0 for t in texts)])  # the character at which each text begins, and the end
        raw, begin, words, done = text.encode(), [np.zeros(1 if text else 0, dtype=np.int64)], [np.zeros(1, dtype=np.int64)], 0
        for lo in range(0, len(text), SPLIT_CHARS):
            code = np.frombuffer(text[lo : lo + SPLIT_CHARS + 1].encode("utf-32-le"), dtype="<u4")
            at = place[code]
            cut = apart[at[:-1] * side + at[1:]]
            a, b = np.searchsorted(firsts, (lo + 1, lo + len(cut) + 1))
            cut[firsts[a:b] - lo - 1] = True  # a text's end is one, whatever stands there
            here = np.flatnonzero(cut)
            begin.append(here + (lo + 1))
            if len(raw) == len(text):
                words.append(here + (lo + 1))
            else:
                ends = np.cumsum((code > 0x7F).astype(np.uint8) + (code > 0x7FF) + (code > 0xFFFF) + np.uint8(1), dtype=np.int64) + done
                words.append(ends[here])
                done = int(ends[SPLIT_CHARS - 1]) if len(code) > SPLIT_CHARS else 0
        begin, offsets = np.concatenate(begin), np.concatenate([*words, np.full(1 if text else 0, len(raw), dtype=np.int64)])
        counts = np.diff(np.searchsorted(begin, firsts))
        return pa.Array.from_buffers(pa.large_string(), len(begin), [None, pa.py_buffer(offsets), pa.py_buffer(raw)]), counts

    def cut(texts: list[str | None]) -> tuple[pa.Array, np.ndarray, np.ndarray]:
        words, counts = (by_pattern if joined is None else by_pairs)(texts)
        numbered = words.dictionary_encode()
        return numbered.dictionary, numbered.indices.to_numpy(), counts

    return cut


def _packed(numbers: np.ndarray) -> bytes:
    """Numbers by planes of bytes, the highest planes left out where all are zero, compressed."""
    planes = numbers.view(np.uint8).reshape(-1, 4).T
    used = 4 if len(numbers) and numbers.max() >> 24 else 3 if len(numbers) and numbers.max() >> 16 else 2
    return bytes([used]) + zlib.compress(planes[:used].tobytes(), 1)


def _unpacked(raw: bytes) -> np.ndarray:
    planes = np.frombuffer(zlib.decompress(raw[1:]), dtype=np.uint8).reshape(raw[0], -1)
    out = np.zeros((planes.shape[1], 4), dtype=np.uint8)
    out[:, : raw[0]] = planes.T
    return out.view("<u4")[:, 0]


def _reads_the_same(docs: DataFrame) -> bool:
    """Whether ``docs`` is a plain scan of files, which gives the same rows in the same order whenever it runs."""
    todo = [docs._jdf.queryExecution().optimizedPlan()]
    while todo:
        node = todo.pop()
        if node.nodeName() not in ("Project", "Filter", "LogicalRelation") or not node.deterministic():
            return False
        todo += [node.children().apply(i) for i in range(node.children().size())]
    return True


def _chunks(docs: DataFrame, keep: list[str], text: str, pieces: Pieces, words: bool = True, texts: bool = True) -> DataFrame:
    """Rows of chunks (``chunk``): their different words (``at``, ``word``), and their texts (``doc``, ``codes``: packed numbers of words).

    A chunk is named by a hash of its first document, its place in its task and its words, so that texts never meet words of other
    numbers: where two runs over ``docs``, one for the words and one for the texts, cut different chunks, the query fails.
    """
    pattern, joined = pieces.pattern, pieces.joined
    doc_type = StructType([docs.schema[c] for c in keep])
    schema = StructType([StructField("chunk", LongType())] + [StructField("at", IntegerType()), StructField("word", StringType())] * words + [StructField("doc", doc_type), StructField("marked", BooleanType()), StructField("codes", BinaryType())] * texts)
    n_keep = len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cut = _cutter(pattern, joined)
        tables, parts, size, at = [], [], 0, 0

        def chunk(tables, parts, at):
            both = pa.concat_arrays(tables).dictionary_encode()
            spelt, number = pa.compute.replace_substring(both.dictionary, " ", MARK), both.indices.to_numpy().astype("<u4")
            lengths = [*map(len, tables)]
            del both, tables[:]  # what is done with goes, here and below
            named = hashlib.blake2b(f"{at} {len(spelt)} {parts[0][0][0].as_py()!r}".encode("utf-8", "surrogatepass"), digest_size=8)
            for i in range(0, len(spelt), 10_000):
                named.update("\0".join(spelt[i : i + 10_000].to_pylist()).encode("utf-8", "surrogatepass"))
            name = int.from_bytes(named.digest(), "little", signed=True)
            kinds = parts[0][0].type
            for i in range(0, len(spelt) if words else 0, 10_000):
                part = spelt[i : i + 10_000]
                m = len(part)
                cols = [pa.array([name] * m, pa.int64()), pa.array(np.arange(i, i + m), pa.int32()), part.cast(pa.string())]
                yield pa.RecordBatch.from_arrays(cols + [pa.nulls(m, kinds), pa.nulls(m, pa.bool_()), pa.nulls(m, pa.binary())] * texts, names=schema.names)
            for length in lengths if texts else ():
                d, marked, found, counts = parts.pop(0)
                m, ends = len(d), np.cumsum(counts)
                found, number = number[:length][found], number[length:]
                codes = [_packed(found[j - k : j]) for j, k in zip(ends.tolist(), counts.tolist(), strict=True)]
                cols = [pa.array([name] * m, pa.int64())] + [pa.nulls(m, pa.int32()), pa.nulls(m, pa.string())] * words
                yield pa.RecordBatch.from_arrays([*cols, d, pa.array(marked, pa.bool_()), pa.array(codes, pa.binary())], names=schema.names)

        for b in (p for x in batches for p in portions(x, n_keep)):
            every = b.column(n_keep).to_pylist()
            table, found, counts = cut(every)
            tables.append(table)
            if texts or not parts:
                # a copy: a slice would hold the batch with its texts
                doc = pa.StructArray.from_arrays([c.take(pa.array(np.arange(len(c)))) for c in b.columns[:n_keep]], fields=[b.schema.field(i) for i in range(n_keep)])
                parts.append((doc, [t is not None and MARK in t for t in every], found, counts) if texts else (doc,))
            size += sum(len(t) for t in every if t)
            if size >= CHUNK_BYTES:
                yield from chunk(tables, parts, at)
                tables, parts, size, at = [], [], 0, at + 1
        if tables:
            yield from chunk(tables, parts, at)

    return docs.select(*(F.col(c) for c in keep), F.col(text)).mapInArrow(run, schema)


def encode(docs: DataFrame, pieces: Pieces, *, text: str = "text", keep: list[str] | None = None, ids: bool = True) -> DataFrame:
    """``keep`` columns with n_tokens, n_byte_tokens, round_trip, ids_sha256 and, if asked for, ids.

    ids_sha256 is of the ids as little-endian 32-bit numbers; round_trip says that decoding gives the text back.
    """
    spark = docs.sparkSession
    small_batches(spark)
    keep = [c for c in (docs.columns if keep is None else keep) if c != text and c not in RESULTS]
    plain = [f"c{i}" for i in range(len(keep))] or ["none"]
    d = docs.select(*([F.col(f"`{c}`").alias(x) for c, x in zip(keep, plain, strict=True)] or [F.lit(0).alias("none")]), F.col(f"`{text}`").alias("text"))
    folder = f"{shared_folder(spark)}/chunks"
    again = _reads_the_same(d)  # then the texts' numbers, most of a chunk, are made once more and never written here
    _chunks(d, plain, "text", pieces, texts=not again).write.option("compression", "zstd").parquet(folder)
    table = spark.read.parquet(folder)
    numbered = _chunks(d, plain, "text", pieces, words=False) if again else table.where(F.col("codes").isNotNull())
    spelt = table.where(F.col("word").isNotNull()).select("word", "chunk", "at")
    chunks = spelt.where(F.col("at") == 0).count()
    slices = max(1, -(-2 * chunks // SLICE) if chunks > SLICE else 1)  # a hash deals chunks to slices of half that size on average
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-spelt.count() // (2 * LATTICE_WORDS)))
    spelt = spelt.withColumn("slice", F.pmod(F.xxhash64("chunk"), F.lit(slices)).cast("int")).repartition(parts, "word", "slice")
    gathered = spelt.groupBy("word", "slice").agg(F.collect_list(F.struct("chunk", "at")).alias("places"))
    none = F.lit(None).cast(numbered.schema["doc"].dataType)
    words = segmentations(gathered, pieces).select("chunk", F.lit(False).alias("is_text"), "data", "at", "size", "fine", none.alias("doc"))
    nothing = F.lit(None).cast("binary")
    texts = numbered.select("chunk", F.lit(True), F.col("codes"), nothing, nothing, F.when(F.col("marked"), F.lit(b"\x00")).otherwise(F.lit(b"\x01")), "doc")
    rows = words.union(texts).repartition("chunk").sortWithinPartitions("chunk", "is_text")  # words first
    byte0, packed = pieces.byte0, pieces.packed

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, flat, ready = None, [], None
        size = np.dtype(packed).itemsize

        for b in batches:
            chunk, text_row = b.column(0).to_numpy(), b.column(1).to_numpy(zero_copy_only=False)
            cut = [0, *(np.flatnonzero((chunk[1:] != chunk[:-1]) | (text_row[1:] != text_row[:-1])) + 1).tolist(), len(chunk)]
            for i, j in zip(cut[:-1], cut[1:], strict=True):
                x = b.slice(i, j - i)
                if not len(x):
                    continue
                if chunk[i] != now:
                    now, flat, ready = chunk[i], [], None
                if not text_row[i]:
                    for data, places, sizes, fine in zip(*(x.column(k).to_pylist() for k in (2, 3, 4, 5)), strict=True):
                        places = np.cumsum(_unpacked(places), dtype=np.int64)
                        flat.append((np.frombuffer(data, dtype=packed), places, _unpacked(sizes), np.unpackbits(np.frombuffer(fine, dtype=np.uint8), count=len(places)).astype(bool)))
                    continue
                if ready is None:  # all words of the chunk are here
                    values, at, times, fine = (np.concatenate(c) for c in zip(*flat, strict=True)) if flat else (np.zeros(0, packed), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool))
                    flat, start, length, good = [], np.zeros(len(at), np.int64), np.zeros(len(at), np.int64), np.zeros(len(at), bool)
                    start[at], length[at], good[at] = np.cumsum(times, dtype=np.int64) - times, times, fine
                    ready = values, start, length, good
                values, start, length, good = ready
                for lo in range(0, len(x), 256):
                    part = x.slice(lo, 256)
                    got, ok = [], np.array([f == b"\x01" for f in part.column(5).to_pylist()], dtype=bool)
                    for k, raw in enumerate(part.column(2).to_pylist()):
                        w = _unpacked(raw)
                        n = length[w]
                        stop = np.cumsum(n)
                        where = np.arange(int(stop[-1]) if len(stop) else 0) + np.repeat(start[w] - stop + n, n)
                        got.append(values[where].astype("<i4"))
                        ok[k] &= bool(good[w].all())
                    doc = part.column(6)
                    cols = [*(doc.field(i) if not doc.offset else pa.compute.struct_field(doc, [i]) for i in range(doc.type.num_fields))]
                    cols = [c if len(c) == len(part) else c.slice(doc.offset, len(part)) for c in cols]
                    cols += [pa.array([len(a) for a in got], pa.int64()), pa.array([int(((a >= byte0) & (a < byte0 + 256)).sum()) if byte0 is not None else 0 for a in got], pa.int64()), pa.array(ok, pa.bool_()), pa.array([hashlib.sha256(a.tobytes()).hexdigest() for a in got], pa.string())]
                    if ids:
                        cols.append(pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(a) for a in got])]), pa.int32()), pa.array(np.concatenate(got) if got else np.zeros(0, "<i4"), pa.int32())))
                    yield pa.RecordBatch.from_arrays(cols, names=[*plain, *RESULTS[:4], *["ids"] * ids])

    fields = [d.schema[c] for c in plain] + [StructField("n_tokens", LongType()), StructField("n_byte_tokens", LongType()), StructField("round_trip", BooleanType()), StructField("ids_sha256", StringType())] + [StructField("ids", ArrayType(IntegerType()))] * ids
    out = rows.select("chunk", "is_text", "data", "at", "size", "fine", "doc").mapInArrow(run, StructType(fields))
    return out.select(*(F.col(x).alias(c) for c, x in zip(keep, plain, strict=False)), *RESULTS[:4], *["ids"] * ids)


def decode(encoded: DataFrame, pieces: Pieces, ids: str = "ids", out: str = "text") -> DataFrame:
    """``encoded`` with the text that its ids stand for."""
    shared = encoded.sparkSession.sparkContext.broadcast(({i: p for p, i, _ in pieces.rows}, pieces.byte0))

    @F.pandas_udf("string")
    def run(col: pd.Series) -> pd.Series:
        piece, byte0 = shared.value
        return col.map(lambda x: None if x is None else decode_ids(x, piece, byte0))

    return encoded.withColumn(out, run(F.col(ids)))


def query(spark: SparkSession, sf_dir: str, model: str = MODEL) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return encode(docs, Pieces.load(model), ids=False)
