"""Best-two-fit packing of token sequences.

Documents become pieces of at most ``capacity`` tokens.  Packing decisions depend on lengths alone, so they are
made on the histogram of lengths, which has ``capacity`` entries at every input size: fill a bin greedily with
the longest piece that fits; then take out its smallest piece when two pieces that are still unpacked fill the
grown gap more tightly; repeat the recipe as often as the histogram allows.  Spark counts the lengths, numbers
the pieces of each length, and looks each piece's number up in the recipes.

Defined cases: a null or empty text is the end token alone; a text longer than the capacity is cut, all other
documents stay whole; repeated rows are packed each; an empty table gives an empty result; other columns are
not read.  Equal lengths are numbered by a hash of the id, then by id, piece and crc.
"""

from __future__ import annotations

import os
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyless.workspace import small_batches, written

CAPACITY = 2048
END_TOKEN = 0
SALTS = 64
PART_ROWS = 2_000_000
STEMS_HELD = 150_000
SLICE_BYTES = 12 << 20


#: Letters (below U+0130, where case is simple), then signs other than the apostrophe, which starts units of its own.
STEM = r"^(?P<stem>[A-Za-z\x{aa}\x{b5}\x{ba}\x{c0}-\x{d6}\x{d8}-\x{f6}\x{f8}-\x{12f}]+)(?P<tail>[!-&(-/:-@\[-`{-~]*)$"


def gather(flat: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The runs of an array put end to end."""
    ends = np.cumsum(lengths)
    return flat[np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - lengths), lengths)]


class Encoder:
    """Token ids of whole texts.

    No token crosses white space, letters are one unit of the tokenizer and signs after them another, and case does not
    matter: so Arrow splits the texts, finds the distinct words, stems and tails of a slice, and only stems that are not
    known yet reach the tokenizer, many at a time.  Up to ``STEMS_HELD`` are kept.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a worker has one core
        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab()
        self.last = np.zeros(max(vocabulary.values()) + 1, bool)  # tokens that end a unit
        self.last[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        self.stems: dict[str, bytes] = {}
        self.others: dict[str, bytes] = {}

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4")

    def _of_stems(self, stems: list[str]) -> list[bytes]:
        if len(self.stems) > STEMS_HELD:
            self.stems.clear()
        new = [s for s in stems if s not in self.stems]
        for at in range(0, len(new), 5000):
            part = new[at : at + 5000]
            ids = self._ids(" ".join(part))
            data, start = ids.tobytes(), 0
            for stem, end in zip(part, (4 * (np.flatnonzero(self.last[ids]) + 1)).tolist(), strict=True):
                self.stems[stem] = data[start:end]
                start = end
        return [self.stems[s] for s in stems]

    def _of_others(self, words: list[str]) -> list[bytes]:
        if len(self.others) > STEMS_HELD // 4:
            self.others.clear()
        for w in words:
            if w not in self.others:
                self.others[w] = self._ids(w).tobytes()
        return [self.others[w] for w in words]

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts end to end, and where each text's begin (one more entry than texts)."""
        lists = pc.ascii_split_whitespace(texts.fill_null(""))
        spread = lists.flatten().dictionary_encode()
        words, at = spread.dictionary, spread.indices.to_numpy()
        offsets = lists.offsets.to_numpy() - lists.offsets[0].as_py()
        found = pc.extract_regex(words, pattern=STEM)
        known = found.is_valid().to_numpy(zero_copy_only=False)
        stem = pc.utf8_lower(pc.struct_field(found, "stem")).dictionary_encode()
        tail = pc.struct_field(found, "tail").dictionary_encode()
        stems, tails = stem.dictionary.to_pylist(), tail.dictionary.to_pylist()
        rest = words.filter(pa.array(~known)).to_pylist()
        parts = [*self._of_stems(stems), *self._of_others(tails), *self._of_others(rest)]
        flat = np.frombuffer(b"".join(parts), dtype="<u4")
        sizes = np.append(np.fromiter(map(len, parts), np.int64, len(parts)) // 4, 0)
        places = np.cumsum(sizes) - sizes
        two = np.full((len(words), 2), len(parts))  # the last part is empty
        two[known, 0] = stem.indices.drop_null().to_numpy()
        two[known, 1] = len(stems) + tail.indices.drop_null().to_numpy()
        two[~known, 0] = len(stems) + len(tails) + np.arange(len(rest))
        flat = gather(flat, places[two.ravel()], sizes[two.ravel()])
        sizes = sizes[two].sum(axis=1)
        places = np.cumsum(sizes) - sizes
        ends = np.append(0, np.cumsum(sizes[at]))
        return gather(flat, places[at], sizes[at]), ends[offsets]


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One a worker process, so that what it knows serves one task after the other."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def few_at_a_time(texts: pa.Array, most: int = SLICE_BYTES):
    """Slices of about ``most`` bytes (one text at least), with the place of their first text."""
    ends, at = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)), 0
    while at < len(texts):
        before = ends[at - 1] if at else 0
        end = max(at + 1, int(np.searchsorted(ends, before + most, side="right")))
        yield at, texts.slice(at, end - at)
        at = end


def pieces(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, keep_ids: bool = False) -> DataFrame:
    """Rows ``doc_id, piece, start, length, ids_crc32`` (and ``ids`` where asked for)."""
    small_batches(docs.sparkSession)
    id_type = docs.schema[id_col].dataType.simpleString()

    def tokenize(batches):
        encode, end = encoder(tokenizer_path), np.array([END_TOKEN], dtype="<u4")
        for batch in batches:
            at, piece, start, length, crc, held = [], [], [], [], [], []
            for before, texts in few_at_a_time(batch.column(1)):
                ids, bounds = encode(texts)
                bounds = bounds.tolist()
                for i in range(len(texts)):
                    first, last = bounds[i], bounds[i + 1]
                    for k, a in enumerate(range(first, last + 1, capacity)):  # the end token stands at place last
                        part = ids[a : min(a + capacity, last)]
                        closing = a + capacity > last
                        check = zlib.crc32(part)
                        at.append(before + i)
                        piece.append(k)
                        start.append(a - first)
                        length.append(len(part) + closing)
                        crc.append(zlib.crc32(end, check) if closing else check)
                        if keep_ids:
                            held.append(np.append(part, end[:closing]).astype("<i4"))
            columns = [batch.column(0).take(pa.array(at, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            if keep_ids:
                columns.append(pa.array(held, pa.list_(pa.int32())))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(columns, names)

    schema = f"doc_id {id_type}, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * keep_ids
    return docs.select(F.col(f"`{id_col}`"), F.col(f"`{text_col}`").cast("string")).mapInArrow(tokenize, schema)


def recipes(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, list[int]]]:
    """``(times, lengths of one bin in order)``; together they use up the histogram.

    Each turn exhausts some length down to less than one recipe's use of it, so the list has some thousand entries
    for capacity 2048 whatever the counts are.
    """
    left = np.zeros(capacity + 1, dtype=np.int64)
    for length, n in histogram.items():
        left[length] = n
    out = []
    top = capacity
    while True:
        while top > 0 and not left[top]:
            top -= 1
        if not top:
            return out
        chosen, gap = [], capacity
        while gap > 0:
            fitting = np.flatnonzero(left[1 : min(gap, top) + 1])
            if not len(fitting):
                break
            longest = int(fitting[-1]) + 1
            many = min(int(left[longest]), gap // longest) if longest * 2 <= gap and chosen else 1
            chosen += [longest] * many
            left[longest] -= many
            gap -= longest * many
        if gap and len(chosen) > 1:
            chosen = two_for_smallest(chosen, gap, left)
        uses = np.bincount(chosen, minlength=capacity + 1)
        used = np.flatnonzero(uses)
        times = 1 + int((left[used] // uses[used]).min())
        left[used] -= uses[used] * (times - 1)
        out.append((times, chosen))


def two_for_smallest(chosen: list[int], gap: int, left: np.ndarray) -> list[int]:
    """Replace the smallest piece by the two unpacked pieces that fill the grown gap most tightly, if they beat it."""
    smallest = chosen[-1]
    room = gap + smallest
    lengths = np.flatnonzero(left[: room + 1])
    best, pair = smallest, None
    if len(lengths):
        partner = np.searchsorted(lengths, room - lengths, side="right") - 1
        for a, j in zip(lengths[::-1], partner[::-1], strict=True):
            if j < 0 or a < lengths[j] and pair:
                continue
            b = int(lengths[j])
            if a == b and left[a] < 2:
                if j == 0:
                    continue
                b = int(lengths[j - 1])
            if a + b > best:
                best, pair = int(a) + b, (int(a), b)
    if pair is None:
        return chosen
    left[smallest] += 1
    for length in pair:
        left[length] -= 1
    return [*chosen[:-1], *sorted(pair, reverse=True)]


def plan(made: list[tuple[int, list[int]]]) -> dict[int, np.ndarray]:
    """For each length, rows ``first number, first bin, place in recipe's uses, uses, ...`` as arrays for look-up."""
    rows: dict[int, list] = {}
    at: dict[int, int] = {}
    bin_id = 0
    for times, lengths in made:
        offset, offsets = 0, {}
        for length in lengths:
            offsets.setdefault(length, []).append(offset)
            offset += length
        for length, places in offsets.items():
            rows.setdefault(length, []).append((at.get(length, 0), bin_id, places))
            at[length] = at.get(length, 0) + times * len(places)
        bin_id += times
    return rows


def assign(numbered: DataFrame, made: list[tuple[int, list[int]]]) -> DataFrame:
    """Add ``sequence_id, offset`` to rows with ``length`` and ``number`` (from 0 within a length)."""
    rows = plan(made)

    def look_up(batches):
        starts = {n: np.array([r[0] for r in v]) for n, v in rows.items()}
        for batch in batches:
            length, number = batch.column("length").to_numpy(), batch.column("number").to_numpy()
            seq, off = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for n in np.unique(length):
                mine = np.flatnonzero(length == n)
                which = np.searchsorted(starts[n], number[mine], side="right") - 1
                for w in np.unique(which):
                    first, bin_id, places = rows[n][w]
                    own = mine[which == w]
                    q, r = np.divmod(number[own] - first, len(places))
                    seq[own] = bin_id + q
                    off[own] = np.array(places)[r]
            keep = [i for i, name in enumerate(batch.schema.names) if name != "number"]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in keep), pa.array(seq), pa.array(off)], [*(batch.schema.names[i] for i in keep), "sequence_id", "offset"])

    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in numbered.schema if f.name != "number")
    return numbered.mapInArrow(look_up, f"{kept}, sequence_id long, offset long")


def pack(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, keep_ids: bool = False) -> DataFrame:
    """Pieces with the sequence and the offset that they are packed at."""
    cuts = written(pieces(docs, tokenizer_path, id_col, text_col, capacity, keep_ids), "pieces")
    histogram = {r["length"]: r["n"] for r in cuts.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most capacity rows
    # the pieces of one length are numbered in parts of about PART_ROWS, however many there are
    salts = max(SALTS, -(-max(histogram.values(), default=0) // PART_ROWS))
    cuts = cuts.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    parts = cuts.groupBy("length", "salt").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    offsets = parts.select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("first"))
    inside = Window.partitionBy("length", "salt").orderBy(F.xxhash64(F.lit(7), "doc_id"), "doc_id", "piece", "ids_crc32")
    numbered = cuts.withColumn("inside", F.row_number().over(inside) - 1).join(offsets, ["length", "salt"]).withColumn("number", (F.col("inside") + F.col("first")).cast("long"))
    return assign(numbered.drop("inside", "first", "salt"), recipes(histogram, capacity))


def op7_best_two_fit(spark, sf_dir: str, tokenizer_path: str | None = None) -> DataFrame:
    packed = pack(spark.read.parquet(f"{sf_dir}/documents.parquet"), tokenizer_path or default_tokenizer())
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def default_tokenizer() -> str:
    from keyless import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
