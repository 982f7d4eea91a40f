"""Language identification as inference in a multilingual mixture.

A model of letter trigrams a language gives every word of a text one likelihood a language.  Expectation-
maximisation, run until no proportion moves by more than ``TOLERANCE``, estimates the language proportions of the
text; languages, however small their share, are then left out one after another only as long as the likelihood, penalised by half the logarithm of the number of words for each free proportion, does
not fall.  The prediction is the language with the largest proportion, the score that proportion.

The models are fitted on a bounded sample: ``SAMPLE`` labelled documents a language in expectation, taken by a
hash of the id.  Everything else covers whole texts.

Defined cases: null texts and texts without a letter are ``und`` with score 0; ties go to the language that
sorts first; more than ``MOST_LANGUAGES`` labels are refused, as each costs a megabyte of model; a null id is not held out; a table without labelled rows gives ``und`` throughout; repeated rows
and other columns change nothing.  Very long texts are worked through in slices.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from keyless.workspace import small_batches

SAMPLE = 3000
CODES = 64**3
SMOOTHING = 0.3
SLICE_BYTES = 4 << 20
TOLERANCE, MOST_ROUNDS = 1e-3, 200
MOST_LANGUAGES = 500
#: Dashes, quotation marks and other signs outside ASCII are no letters: U+0080 to U+00BF and U+2000 to U+207F.
SIGNS = re.compile(rb"\xc2[\x80-\xbf]|\xe2[\x80\x81][\x80-\xbf]")
UNKNOWN = "und"


def held_out(id_col: Column) -> Column:
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def byte_classes() -> np.ndarray:
    """Letters 1 to 26 without case, bytes of other scripts 27 to 63, everything else a gap."""
    table = np.zeros(256, np.uint32)
    for b in range(26):
        table[ord("a") + b] = table[ord("A") + b] = b + 1
    for b in range(128, 256):
        table[b] = 27 + (b - 128) % 37
    return table


CLASSES = byte_classes()


def blanked(data: bytes) -> bytes:
    """Signs outside ASCII as spaces, at equal length."""
    return SIGNS.sub(lambda m: b" " * len(m[0]), data)


def trigrams(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Trigram codes inside words (with the gaps beside them), and the number of gaps before each."""
    classes = CLASSES[np.frombuffer(blanked(data), np.uint8)]
    letter = classes > 0
    classes = classes[letter | np.r_[True, letter[:-1]]]
    if len(classes) < 3:
        return np.zeros(0, np.uint32), np.zeros(0, np.int64)
    codes = classes[:-2] << 12 | classes[1:-1] << 6 | classes[2:]
    inside = classes[1:-1] > 0
    return codes[inside], np.cumsum(classes[:-1] == 0)[1:][inside]


def slices(data: bytes, most: int) -> Iterator[bytes]:
    """Parts of at most about ``most`` bytes, cut at spaces where there are any."""
    at = 0
    while at < len(data):
        end = at + most
        if end < len(data):
            space = data.rfind(b" ", at, end)
            end = space if space > at else end
        yield b" " + data[at:end] + b" "
        at = end


def word_scores(data: bytes, model: np.ndarray, most: int) -> np.ndarray:
    """Log-likelihood of every word (rows) under every language."""
    found = []
    for part in slices(data, most):
        codes, word = trigrams(part)
        if len(codes):
            found.append(np.add.reduceat(model[codes], np.flatnonzero(np.diff(word, prepend=-1)), axis=0))
    return np.concatenate(found) if found else np.zeros((0, model.shape[1]), np.float32)


def proportions(scores: np.ndarray, starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Language proportions of each document whose words start at ``starts``; zero where a language is left out."""
    top = scores.max(axis=1, keepdims=True)
    likely = np.exp(np.maximum(scores - top, -60)).astype(np.float64)
    document = np.repeat(np.arange(len(starts)), counts)

    def part(chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Words, documents and starts of the chosen documents."""
        n = counts[chosen]
        first = np.r_[0, np.cumsum(n)[:-1]]
        return np.repeat(starts[chosen] - first, n) + np.arange(n.sum()), np.repeat(np.arange(len(chosen)), n), first

    def fit(share: np.ndarray, chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rounds for the chosen documents until their shares rest; those that rest leave.  Log-likelihoods of all chosen."""
        share = share.copy()
        moving = chosen
        words, of, first = part(moving)
        for _ in range(MOST_ROUNDS):
            joint = likely[words] * share[moving][of]
            joint /= np.maximum(joint.sum(axis=1, keepdims=True), 1e-300)
            new = np.add.reduceat(joint, first, axis=0) / counts[moving][:, None]
            far = np.abs(new - share[moving]).max(axis=1) > TOLERANCE
            share[moving] = new
            if not far.any():
                break
            if not far.all():
                moving = moving[far]
                words, of, first = part(moving)
        words, of, first = part(chosen)
        whole = np.log(np.maximum((likely[words] * share[chosen][of]).sum(axis=1), 1e-300))
        return share, np.add.reduceat(whole, first)

    languages = scores.shape[1]
    everyone = np.arange(len(starts))
    share, fits = fit(np.full((len(starts), languages), 1 / languages), everyone)
    price = 0.5 * np.log(counts + 1.0)
    open_ = everyone[(share > 0).sum(axis=1) > 1]
    while len(open_):
        used = share[open_] > 0
        least = np.where(used, share[open_], 2).argmin(axis=1)
        less = share.copy()
        less[open_, least] = 0
        less[open_] /= np.maximum(less[open_].sum(axis=1, keepdims=True), 1e-300)
        less, fewer = fit(less, open_)
        better = fewer + price[open_] >= fits[open_]
        done = open_[better]
        share[done], fits[done] = less[done], fewer[better]
        open_ = done[(share[done] > 0).sum(axis=1) > 1]
    return share


def fit_model(docs: DataFrame, id_col: str, text_col: str, lang_col: str, sample: int = SAMPLE) -> tuple[list[str], np.ndarray]:
    """Languages in order and their log-probabilities of trigrams.  At most 64^3 counts a language reach the driver."""
    labelled = docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{text_col}`").cast("string").alias("text"), F.col(f"`{lang_col}`").cast("string").alias("lang")).filter(F.col("lang").isNotNull() & ~held_out(F.col("id")))
    sizes = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).limit(MOST_LANGUAGES + 1).collect()}
    if len(sizes) > MOST_LANGUAGES:
        raise ValueError(f"{len(sizes)} language labels, more than {MOST_LANGUAGES}: clean the label column first")
    if not sizes:
        return [], np.zeros((CODES, 0), np.float32)
    part = F.pmod(F.xxhash64(F.lit(5), "id"), F.lit(1 << 30))
    bound = F.create_map(*[x for lang, n in sizes.items() for x in (F.lit(lang), F.lit(int(min(1.0, sample / n) * (1 << 30))))])
    chosen = labelled.filter((part < bound[F.col("lang")]) & F.col("text").isNotNull()).select("lang", "text")

    def count(batches):
        held: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist(), strict=True):
                counts = held.setdefault(lang, np.zeros(CODES, np.int64))
                for piece in slices(text, SLICE_BYTES):
                    codes, n = np.unique(trigrams(piece)[0], return_counts=True)
                    counts[codes] += n
        for lang, counts in held.items():
            codes = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(codes), pa.string()), pa.array(codes, pa.int32()), pa.array(counts[codes], pa.int64())], ["lang", "code", "n"])

    counted = chosen.mapInArrow(count, "lang string, code int, n long").groupBy("lang", "code").agg(F.sum("n").alias("n")).toPandas()
    languages = sorted(sizes)
    table = np.full((CODES, len(languages)), SMOOTHING, np.float64)
    for k, lang in enumerate(languages):
        own = counted[counted["lang"] == lang]
        table[own["code"], k] += own["n"]
    return languages, np.log(table / table.sum(axis=0)).astype(np.float32)


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE, whole_rows: bool = False) -> DataFrame:
    """Rows ``doc_id, held_out, lang_pred, score, languages, shares``, one a row of the input; ``whole_rows`` has the row as a struct for the id."""
    small_batches(docs.sparkSession)
    languages, model = fit_model(docs, id_col, text_col, lang_col, sample)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 64^3 floats a language, whatever the input
    most = max(1 << 16, SLICE_BYTES // max(1, len(languages)))
    first = F.struct(*[F.col(f"`{c}`") for c in docs.columns]) if whole_rows else F.col(f"`{id_col}`")
    place = docs.columns.index(text_col)
    name = "row" if whole_rows else "doc_id"

    def predict(batches):
        model = shared.value
        for batch in batches:
            texts = (batch.column(0).field(place) if whole_rows else batch.column(2)).cast(pa.string()).cast(pa.binary()).to_pylist()
            found: list[tuple] = [(UNKNOWN, 0.0, [], [])] * len(texts)
            at = 0
            while at < len(texts):
                end, size = at, 0
                while end < len(texts) and (end == at or size + len(texts[end] or b"") <= most):
                    size += len(texts[end] or b"")
                    end += 1
                _some(texts, at, end, model, found)
                at = end
            pred, score, sets, shares = zip(*found, strict=True) if found else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(sets, pa.list_(pa.string())), pa.array(shares, pa.list_(pa.float64()))], [name, "held_out", "lang_pred", "score", "languages", "shares"])

    def _some(texts, first, end, model, found):
        own = [i for i in range(first, end) if languages and texts[i] and _has_letter(texts[i])]
        scores = [word_scores(texts[i], model, most) for i in own] if len(own) == 1 else _together([texts[i] for i in own], model)
        kept = [(i, s) for i, s in zip(own, scores, strict=True) if len(s)]
        if not kept:
            return
        counts = np.array([len(s) for _, s in kept])
        share = proportions(np.concatenate([s for _, s in kept]), np.r_[0, np.cumsum(counts)[:-1]], counts)
        for (i, _), row in zip(kept, share, strict=True):
            order = np.argsort(-row, kind="stable")
            order = order[row[order] > 0]
            found[i] = (languages[order[0]], float(min(1.0, row[order[0]])), [languages[k] for k in order], [float(row[k]) for k in order])

    ready = docs.select(first.alias(name), held_out(F.col(f"`{id_col}`")).alias("held_out"), *([] if whole_rows else [F.col(f"`{text_col}`").cast("string").alias("text")]))
    return ready.mapInArrow(predict, T.StructType([ready.schema[0], *T._parse_datatype_string("held_out boolean, lang_pred string, score double, languages array<string>, shares array<double>")]))


def keep_known(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE) -> DataFrame:
    """The documents that a language was found for, with all their columns."""
    return identify(docs, id_col, text_col, lang_col, sample, whole_rows=True).filter(F.col("lang_pred") != UNKNOWN).select("row.*")


def _together(texts: list[bytes], model: np.ndarray) -> list[np.ndarray]:
    """Word scores of several texts in one go; a text's words are told apart by where their bytes lie."""
    if not texts:
        return []
    data = b" " + b" ".join(texts) + b" "
    classes = CLASSES[np.frombuffer(blanked(data), np.uint8)]
    letter = classes > 0
    keep = np.flatnonzero(letter | np.r_[True, letter[:-1]])
    classes = classes[keep]
    if len(classes) < 3:
        return [np.zeros((0, model.shape[1]), np.float32)] * len(texts)
    codes = classes[:-2] << 12 | classes[1:-1] << 6 | classes[2:]
    inside = classes[1:-1] > 0
    word = np.cumsum(classes[:-1] == 0)[1:][inside]
    starts = np.flatnonzero(np.diff(word, prepend=-1))
    if not len(starts):
        return [np.zeros((0, model.shape[1]), np.float32)] * len(texts)
    scores = np.add.reduceat(model[codes[inside]], starts, axis=0)
    where = keep[1:-1][inside][starts]
    ends = np.cumsum([len(t) + 1 for t in texts])
    return np.split(scores, np.searchsorted(where, ends[:-1] + 0, side="right"))


def _has_letter(text: bytes) -> bool:
    return any(97 <= b <= 122 or 65 <= b <= 90 for b in text[:200]) or any(c.isalpha() for c in text.decode("utf-8", "replace"))


def op10_mixture_language(spark, sf_dir: str) -> DataFrame:
    return identify(spark.read.parquet(f"{sf_dir}/documents.parquet"))
