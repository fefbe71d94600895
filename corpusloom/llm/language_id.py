"""Language identification with interpolated Kneser-Ney character models.

One model a language, all of them in the same sorted hash arrays: a key is the
hash of a character n-gram, its row holds the interpolated log probability
under each language.  A text is normalised to letters and single spaces; its
cross-entropy a character under each language is a sum of look-ups, and the
lowest wins.  A text is rejected when its best cross-entropy lies beyond what
held-back training texts of that language reach.  A language with fewer than
``LEAST_HELD_BACK`` held-back texts that are no copies rejects nothing.

The models are fitted on a bounded sample: ``TRAINING_DOCS`` different labelled
texts a language, expected, chosen by a hash of the text, so that exact copies
count once.  Every document is scored over its whole text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.llm.codepoints import SPACE, back, joined, letters, mixed
from corpusloom.llm.common import for_python, u01, written

ORDER = 4
TRAINING_DOCS, CALIBRATION_SHARE = 600, 0.2
#: Held-back texts that a rejection limit takes, at least, and characters of a passage.  A held-back text is a copy if half its passages are in texts trained on or held back before it.
LEAST_HELD_BACK, PASSAGE = 20, 24
UNKNOWN = "und"
#: Characters after which the posterior of a text no longer sharpens, and how far beyond the worst held-back text rejection begins.
EVIDENCE, MARGIN = 200, 1.5
#: Symbols whose log probabilities are in memory together, and characters of a part of a batch.
SYMBOLS_AT_ONCE, PART_CHARS = 1 << 19, 1 << 19
PRIME = np.uint64(0x9E3779B97F4A7C15)


def symbols(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lower-cased letters with one space for whatever stands between; where each text begins; letters of each text."""
    points, starts = joined(texts, lower=True)
    is_letter = letters()[points]
    values = np.where(is_letter, points, np.uint32(SPACE))
    before = back(is_letter.astype(np.int8), starts, 1, 0)
    keep = is_letter | (before == 1)
    kept = np.zeros(len(points) + 1, np.int64)
    np.cumsum(keep, out=kept[1:])
    count = np.zeros(len(points) + 1, np.int64)
    np.cumsum(is_letter, out=count[1:])
    return values[keep], kept[starts], np.diff(count[starts])


def keys_of(values: np.ndarray, starts: np.ndarray, order: int = ORDER) -> list[np.ndarray]:
    """Hash of the n-gram that ends at each place, for n = 1 .. order; before a text stand spaces."""
    raw = values.astype(np.uint64) + np.uint64(1)
    out = [mixed(raw)]
    for n in range(1, order):
        raw = raw * PRIME + back(values, starts, n, SPACE).astype(np.uint64) + np.uint64(1)
        out.append(mixed(raw + np.uint64(n)))
    return out


@dataclass
class Model:
    """For each order: sorted keys, and log probabilities, a row a key and a column a language; the same for histories' weights."""

    languages: list[str]
    keys: list[np.ndarray]
    logp: list[np.ndarray]
    history: list[np.ndarray]
    weight: list[np.ndarray]
    floor: np.ndarray
    limit: np.ndarray
    centre: np.ndarray


def _keys_of_grams(grams: np.ndarray) -> list[np.ndarray]:
    """grams: a row of characters an n-gram, latest last.  Hash of each suffix, as keys_of has them."""
    raw = grams[:, -1].astype(np.uint64) + np.uint64(1)
    out = [mixed(raw)]
    for n in range(1, grams.shape[1]):
        raw = raw * PRIME + grams[:, -1 - n].astype(np.uint64) + np.uint64(1)
        out.append(mixed(raw + np.uint64(n)))
    return out


def fit(counts: pd.DataFrame, order: int = ORDER) -> Model:
    """counts: lang, gram (order characters), n.  Languages are sorted, so ties go to the first name."""
    languages = sorted(counts["lang"].unique())
    L = len(languages)
    per_order = [[] for _ in range(order)]  # (keys, p, history keys, back-off) of each language
    floor = np.zeros(L, np.float32)
    for lang in languages:
        own = counts[counts["lang"] == lang]
        grams = np.frombuffer("".join(own["gram"]).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(-1, order)
        n = own["n"].to_numpy(np.float64)
        levels = []
        for k in range(order, 0, -1):  # counts at the top, numbers of different left neighbours below
            levels.append((grams, n))
            grams, inverse = np.unique(grams[:, 1:], axis=0, return_inverse=True) if k > 1 else (grams, None)
            n = np.bincount(inverse.reshape(-1)).astype(np.float64) if k > 1 else n
        levels.reverse()
        vocabulary = len(levels[0][0]) + 1
        lower_keys, lower_p = None, None
        for k, (g, c) in enumerate(levels, 1):
            ones, twos = np.count_nonzero(c == 1), np.count_nonzero(c == 2)
            discount = ones / (ones + 2 * twos) if ones and twos else 0.5
            key = _keys_of_grams(g)[-1]
            if k == 1:
                total = c.sum()
                base = discount * len(c) / total / vocabulary
                floor[languages.index(lang)] = np.log(base)
                p, hist, weight = (c - discount) / total + base, None, None
            else:
                hist_all = _keys_of_grams(g[:, :-1])[-1]
                hist, at = np.unique(hist_all, return_inverse=True)
                total, kinds = np.bincount(at, c), np.bincount(at)
                weight = discount * kinds / total
                suffix = _keys_of_grams(g[:, 1:])[-1]
                p = (c - discount) / total[at] + weight[at] * lower_p[np.searchsorted(lower_keys, suffix)]
            by = np.argsort(key)
            lower_keys, lower_p = key[by], p[by]
            per_order[k - 1].append((g[by], lower_keys, lower_p, hist, weight))
    model = Model(languages, [], [], [], [], floor, np.full(L, np.inf), np.zeros(L))
    for k in range(1, order + 1):
        rows = per_order[k - 1]
        if k > 1:
            hist = np.unique(np.concatenate([r[3] for r in rows]))
            weight = np.zeros((len(hist), L), np.float32)
            for i, r in enumerate(rows):
                weight[np.searchsorted(hist, r[3]), i] = np.log(r[4])
            model.history.append(hist)
            model.weight.append(weight)
        keys, first = np.unique(np.concatenate([r[1] for r in rows]), return_index=True)
        grams = np.concatenate([r[0] for r in rows])[first]
        if k == 1:
            logp = np.tile(floor, (len(keys), 1))
        else:  # unseen in a language: its lower order, times what its history leaves
            suffix, hist_key = _keys_of_grams(grams[:, 1:])[-1], _keys_of_grams(grams[:, :-1])[-1]
            logp = model.logp[-1][np.searchsorted(model.keys[-1], suffix)] + weight[np.searchsorted(hist, hist_key)]
        for i, r in enumerate(rows):
            logp[np.searchsorted(keys, r[1]), i] = np.log(r[2])
        model.keys.append(keys)
        model.logp.append(logp.astype(np.float32))
    return model


def _find(sorted_keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.searchsorted(sorted_keys, wanted)
    at[at == len(sorted_keys)] = 0
    return at, sorted_keys[at] == wanted


def _log_probabilities(model: Model, values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Of each symbol after those before it in its text, under each language."""
    keys = keys_of(values, starts, len(model.keys))
    spaces = _keys_of_grams(np.full((1, len(model.keys)), SPACE, np.uint32))
    logp = np.empty((len(values), len(model.languages)), np.float32)
    logp[:] = model.floor
    open_at = np.arange(len(values))
    carried = None
    for k in range(len(model.keys), 0, -1):
        at, there = _find(model.keys[k - 1], keys[k - 1][open_at])
        hit = open_at[there]
        logp[hit] = model.logp[k - 1][at[there]]
        if carried is not None:
            logp[hit] += carried[there]
        missing = ~there
        open_at = open_at[missing]
        carried = carried[missing] if carried is not None else np.zeros((len(open_at), len(model.languages)), np.float32)
        if k > 1 and len(open_at):  # what the history of this order leaves for the next one
            before = back(keys[k - 2], starts, 1, spaces[k - 2][0])[open_at]
            at, there = _find(model.history[k - 2], before)
            carried[there] += model.weight[k - 2][at[there]]
    logp[open_at] += carried
    return logp


def cross_entropies(model: Model, texts: list[str | None], symbols_at_once: int = SYMBOLS_AT_ONCE) -> tuple[np.ndarray, np.ndarray]:
    """Nats a symbol of each text under each language (nan without letters), and letters of each text.

    Symbols go in stretches with as many before them as the model looks back,
    so memory does not grow with the length of a text.
    """
    values, starts, n_letters = symbols(texts)
    total = np.zeros((len(texts), len(model.languages)))
    for a in range(0, len(values), symbols_at_once):
        b, base = min(len(values), a + symbols_at_once), max(0, a - len(model.keys))
        own = _log_probabilities(model, values[base:b], np.clip(starts - base, 0, b - base))[a - base :]
        inside = np.clip(starts - a, 0, b - a)
        full = np.flatnonzero(np.diff(inside))
        total[full] += np.add.reduceat(own, inside[full], axis=0, dtype=np.float64)
    with np.errstate(divide="ignore", invalid="ignore"):
        return -total / np.diff(starts)[:, None] + np.where(n_letters > 0, 0, np.nan)[:, None], n_letters


def predict(model: Model | None, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Language, score, best cross-entropy, letters, rejected."""
    if model is None:
        n = len(texts)
        letters_of = symbols(texts)[2]
        return [UNKNOWN] * n, np.zeros(n), np.full(n, np.nan), letters_of, letters_of == 0
    entropy, n = cross_entropies(model, texts)
    known = n > 0
    filled = np.where(known[:, None], entropy, 0.0)
    best = filled.argmin(axis=1)
    low = filled[np.arange(len(texts)), best]
    score = 1 / np.exp(-(filled - low[:, None]) * np.minimum(n, EVIDENCE)[:, None]).sum(axis=1)
    far = (low - model.centre[best]) / np.sqrt(1 + 100 / np.maximum(n, 1))
    rejected = ~known | (far > model.limit[best])
    return [model.languages[b] if k else UNKNOWN for b, k in zip(best.tolist(), known.tolist(), strict=True)], np.where(known, score, 0.0), np.where(known, low, np.nan), n, rejected


def count_grams(sample: DataFrame, order: int = ORDER) -> DataFrame:
    """lang, gram, n of a sample's texts: counted in the tasks, summed by one shuffle."""
    for_python(sample.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs, texts = np.array(batch.column(0).to_pylist(), object), batch.column(1).to_pylist()
            for lang in dict.fromkeys(langs.tolist()):
                values, starts, _ = symbols([t for t, own in zip(texts, langs, strict=True) if own == lang])
                if not len(values):
                    continue
                grams = np.stack([back(values, starts, n, SPACE) if n else values for n in range(order - 1, -1, -1)], axis=1)
                kinds, n = np.unique(grams, axis=0, return_counts=True)
                whole = kinds.astype("<u4").tobytes().decode("utf-32-le", "surrogatepass")
                yield pa.RecordBatch.from_pydict({"lang": [lang] * len(n), "gram": [whole[order * i : order * (i + 1)] for i in range(len(n))], "n": n.astype(np.int64)})

    return sample.select("lang", "text").mapInArrow(run, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def passages(sample: DataFrame) -> DataFrame:
    """lang, place, passage: a sixteenth of the passages of each text, chosen by hash, and one at least where there is a letter."""
    for_python(sample.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lang, place, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                values, starts, _ = symbols([text])
                if not len(values):
                    continue
                found = np.unique(keys_of(values, starts, PASSAGE)[-1])
                few = found[found % np.uint64(16) == 0]
                few = few if len(few) else found[:1]
                yield pa.RecordBatch.from_pydict({"lang": [lang] * len(few), "place": pa.array([place] * len(few), pa.float64()), "passage": few.view(np.int64)})

    return sample.select("lang", "place", "text").mapInArrow(run, "lang string, place double, passage long")


def uncopied(sample: DataFrame) -> DataFrame:
    """lang, place of the held-back texts that are no copies of texts trained on or held back before them."""
    rank = F.when(F.col("held_back"), F.col("place")).otherwise(-1.0)
    own = passages(sample.withColumn("place", rank))
    first = own.select("lang", "place", (F.min("place").over(Window.partitionBy("lang", "passage")) < F.col("place")).cast("int").alias("old"))
    return first.filter("place >= 0").groupBy("lang", "place").agg(F.avg("old").alias("old")).filter("old < 0.5").select("lang", "place")


def train(docs: DataFrame, usable: Column, per_language: int = TRAINING_DOCS, seed: int = 7) -> Model | None:
    """Fit on a sample of the usable rows with a language and a letter; a part of it is held back to set the rejection limits.

    None if no language can be learned.  ``per_language`` bounds the sample's
    expected texts a language at any size of the table.  A language too small
    for a limit is fitted on all its texts, and its limit is infinite.
    """
    spark = docs.sparkSession
    for_python(spark)
    text_hash = F.xxhash64("text")
    labelled = docs.filter(usable & F.col("lang").isNotNull() & F.col("text").isNotNull())
    sizes = labelled.groupBy("lang").agg(F.approx_count_distinct(text_hash).alias("texts")).collect()
    if not sizes:
        return None
    rate = F.create_map(*[F.lit(x) for r in sizes for x in (r["lang"], min(1.0, per_language / max(r["texts"], 1)))])
    place = u01(seed, text_hash) / F.element_at(rate, F.col("lang"))
    sample = written(labelled.select("lang", "text", place.alias("place")).filter("place < 1").groupBy("lang", "text").agg(F.min("place").alias("place")), "language_sample")
    held = sample.filter(F.col("place") < CALIBRATION_SHARE).groupBy("lang").count().filter(F.col("count") >= LEAST_HELD_BACK)
    enough = [r["lang"] for r in held.collect()]
    sample = sample.withColumn("held_back", (F.col("place") < CALIBRATION_SHARE) & F.col("lang").isin(enough))
    counts = count_grams(sample.filter("NOT held_back")).toPandas()
    counts = counts[counts["gram"].map(lambda g: g.strip() != "")]
    if counts.empty:
        return None
    model = fit(counts)
    if not enough:
        return model
    measured = score(sample.filter("held_back"), model, keep=["lang", "place"]).filter("lang_pred = lang").toPandas()
    measured = measured.merge(uncopied(sample.filter(F.col("lang").isin(enough))).toPandas(), on=["lang", "place"])
    for i, lang in enumerate(model.languages):
        own = measured[measured["lang"] == lang]
        if len(own) >= LEAST_HELD_BACK:
            model.centre[i] = own["cross_entropy"].mean()
            far = (own["cross_entropy"] - model.centre[i]) / np.sqrt(1 + 100 / np.maximum(own["n_letters"], 1))
            model.limit[i] = max(0.1, MARGIN * far.max())
    return model


PREDICTED = "lang_pred string, score double, cross_entropy double, n_letters long, rejected boolean"


def score(docs: DataFrame, model: Model | None, keep: list[str] | None = None) -> DataFrame:
    """Add lang_pred, score, cross_entropy, n_letters, rejected to the columns ``keep`` (all others by default).

    Null texts and texts without a letter are ``und``, score 0, rejected.
    Columns of the input with those names are replaced.
    """
    for_python(docs.sparkSession)
    new = [x.split()[0] for x in PREDICTED.split(", ")]
    keep = [c for c in (docs.columns if keep is None else keep) if c not in new]
    shipped = docs.sparkSession.sparkContext.broadcast(model)
    names = list(dict.fromkeys([*keep, "text"]))
    at = names.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = batch.select(keep) if keep else None
            texts = batch.column(at).to_pylist()
            start = 0
            while start < len(texts):  # 128 texts, or fewer if they are long
                stop, chars = start + 1, len(texts[start] or "")
                while stop < min(len(texts), start + 128) and chars + len(texts[stop] or "") <= PART_CHARS:
                    chars += len(texts[stop] or "")
                    stop += 1
                part = texts[start:stop]
                lang, sure, low, n, rejected = predict(shipped.value, part)
                yield pa.RecordBatch.from_arrays([*(own.slice(start, len(part)).columns if own else ()), pa.array(lang, pa.string()), pa.array(sure, pa.float64()), pa.array(low, pa.float64(), from_pandas=True), pa.array(n, pa.int64()), pa.array(rejected, pa.bool_())], [*keep, *new])
                start = stop

    schema = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in docs.select(*keep).schema)
    return docs.select(*names).mapInArrow(run, schema + PREDICTED)
