"""Language identification by interpolated Kneser-Ney character models.

One model per language over the letters of words with their edges marked. The probabilities of
all languages lie side by side in sorted arrays of n-gram hashes, one array an order, so a
lookup serves every language. A document goes to the language of the lowest cross-entropy a
letter; a calibration share of the sample sets the cross-entropy above which it is rejected.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankscope.llm.common import CACHE, ODD, scramble

ORDER = 5
START, END = 1, 2
DISCOUNT = 0.75
#: Bounds of the labelled sample, whatever the corpus holds: characters a language, and languages, more of which are an error.
SAMPLE_CHARS, LANGUAGES = 1_200_000, 256


def letters(word: str) -> list[str]:
    """Runs of letters of a word, in lower case."""
    low = word.lower()
    return [low] if low.isalpha() else "".join(c if c.isalpha() else " " for c in low).split()


def stream(runs: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of all runs with edge marks, and the place of each symbol in its run (0: the start mark)."""
    if not runs:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    text = np.frombuffer("".join(f"\x01{r}\x02" for r in runs).encode("utf-32-le"), np.uint32).astype(np.uint64)
    starts = np.flatnonzero(text == START)
    sizes = np.diff(np.append(starts, len(text)))
    return text, np.arange(len(text)) - np.repeat(starts, sizes)


def grams(text: np.ndarray, place: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the k-grams that end at each symbol, and where they lie inside one run."""
    h = np.zeros(len(text), np.uint64)
    with np.errstate(over="ignore"):
        for back in range(k - 1, -1, -1):
            h = h * ODD
            h[back:] += text[: max(len(text) - back, 0)] + np.uint64(1)
    return scramble(h ^ np.uint64(k)), place >= k - 1


@dataclass
class Model:
    languages: list[str]
    keys: list[np.ndarray]  # by order, sorted
    logs: list[np.ndarray]  # by order: log probabilities, a column a language
    contexts: list[np.ndarray]
    backs: list[np.ndarray]  # by order of the longer gram: log weight of the shorter one
    floor: np.ndarray
    limit: float = math.inf
    sharpness: float = 4.0  # of the score, fitted on the calibration share

    def symbols(self, text: np.ndarray, place: np.ndarray) -> np.ndarray:
        """By symbol: its log probability after those before it under each language; 0 for start marks."""
        total = np.zeros((len(text), len(self.languages)))
        open_ = np.flatnonzero(place > 0)
        for k in range(ORDER, 0, -1):
            if not len(open_):
                break
            h, inside = grams(text, place, k)
            fits = open_[inside[open_]]
            at, hit = find(self.keys[k - 1], h[fits])
            total[fits[hit]] += self.logs[k - 1][at[hit]]
            done = np.zeros(len(text), bool)
            done[fits[hit]] = True
            miss = fits[~hit]
            if k > 1 and len(miss):
                c, _ = grams(text, place, k - 1)
                at, seen = find(self.contexts[k - 1], c[miss - 1])
                total[miss[seen]] += self.backs[k - 1][at[seen]]
            open_ = open_[~done[open_]]
        total[open_] += self.floor + (self.backs[0][0] if len(self.backs[0]) else 0.0)  # what single letters leave to unseen ones
        return total

    def score(self, runs: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """By run: the log probability under each language, and the number of predicted symbols."""
        text, place = stream(runs)
        total = self.symbols(text, place)
        starts = np.flatnonzero(place == 0)
        if not len(starts):
            return np.zeros((0, len(self.languages))), np.zeros(0, np.int64)
        return np.add.reduceat(total, starts), np.diff(np.append(starts, len(text))) - 1


def find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


def train(samples: dict[str, list[str]]) -> Model:
    """samples: texts by language. Counts of the longest n-grams are raw, shorter ones count distinct left neighbours."""
    names = sorted(samples)
    per = []
    for name in names:
        text, place = stream([r for t in samples[name] for w in t.split() for r in letters(w)])
        rows = []
        for k in range(1, ORDER + 1):
            h, inside = grams(text, place, k)
            use = np.flatnonzero(inside & (place > 0))
            left = place[use] == k - 1  # starts at the start mark: has no left neighbour to count
            ctx = grams(text, place, k - 1)[0][use - 1] if k > 1 else np.zeros(len(use), np.uint64)
            wide = grams(text, place, k + 1)[0][use] if k < ORDER else np.zeros(len(use), np.uint64)
            low = grams(text, place, k - 1)[0][use] if k > 1 else ctx
            if k < ORDER:  # one for each distinct left extension
                inner = ~left
                _, first = np.unique(wide[inner], return_index=True)
                pick = np.concatenate([np.flatnonzero(inner)[first], np.flatnonzero(left)])
            else:
                pick = np.arange(len(use))
            key, first, count = np.unique(h[use][pick], return_index=True, return_counts=True)
            rows.append((key, count.astype(float), ctx[pick][first], low[pick][first]))
        per.append((rows, len(np.unique(text))))
    keys, logs, contexts, backs = [], [], [], []
    floor = np.log(np.array([1.0 / (n + 1000) for _, n in per]))
    for k in range(1, ORDER + 1):
        key, first = np.unique(np.concatenate([rows[k - 1][0] for rows, _ in per]), return_index=True)
        ctx_of = np.concatenate([rows[k - 1][2] for rows, _ in per])[first]
        low_of = np.concatenate([rows[k - 1][3] for rows, _ in per])[first]
        ctx = np.unique(ctx_of)
        value, weight = np.zeros((len(key), len(names))), np.zeros((len(ctx), len(names)))
        for j, (rows, _) in enumerate(per):
            own, count, own_ctx, _ = rows[k - 1]
            at = np.searchsorted(ctx, own_ctx)
            total = np.bincount(at, count, len(ctx))
            kinds = np.bincount(at, minlength=len(ctx))
            some = total > 0
            back = np.where(some, DISCOUNT * kinds / np.where(some, total, 1), 1.0)
            full = np.zeros(len(key))
            full[np.searchsorted(key, own)] = np.maximum(count - DISCOUNT, 0) / total[at]
            of = np.searchsorted(ctx, ctx_of)
            if k == 1:
                below = np.full(len(key), math.exp(floor[j]))
            else:
                at_low, hit = find(keys[k - 2], low_of)
                below = np.where(hit, np.exp(logs[k - 2][at_low, j]) if len(keys[k - 2]) else 0.0, math.exp(floor[j]))
            value[:, j] = np.log(full + back[of] * below)
            weight[:, j] = np.log(back)
        keys.append(key)
        logs.append(value)
        contexts.append(ctx)
        backs.append(weight)
    return Model(names, keys, logs, contexts, backs, floor)


def entropy(model: Model, text: str) -> np.ndarray | None:
    """Nats a symbol under each language; None without letters."""
    logs, n = model.score([r for w in text.split() for r in letters(w)])
    return -logs.sum(0) / n.sum() if n.sum() else None


def fit(docs: DataFrame, sample_chars: int = SAMPLE_CHARS) -> Model:
    """Models from the text and lang of docs, a sample of at most about sample_chars characters a language.

    A document is in the sample by the hash of its text, so equal inputs give equal models; of a
    longer text only its first sample_chars characters are learned from. The three lowest hashes
    of a language always are, so no language is left out. A fifth of the sample only calibrates:
    the limit is the largest cross-entropy seen there, widened by a quarter, and the sharpness of
    the score is the one of least log loss. Rows without text or lang are not used. No usable row
    gives a model of no language; more than LANGUAGES values of lang are an error.
    """
    known = docs.select(F.substring("text", 1, sample_chars).alias("text"), "lang", F.xxhash64("text").alias("h")).where("text is not null and lang is not null")
    sizes = {r.lang: r.n for r in known.groupBy("lang").agg(F.sum(F.length("text")).alias("n")).limit(LANGUAGES + 1).collect()}
    if len(sizes) > LANGUAGES:
        raise ValueError(f"over {LANGUAGES} values of lang; the models of all lie side by side in memory")
    if not sizes:
        return Model([], *[[np.zeros(0, np.uint64)] * ORDER] * 4, np.zeros(0))
    share = F.pmod("h", F.lit(1 << 20)) / float(1 << 20)
    rate = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, sample_chars / max(n, 1)))])
    lowest = Window.partitionBy("lang").orderBy("h", "text")
    drawn_rows = known.where(share < rate[F.col("lang")]).unionByName(known.withColumn("k", F.row_number().over(lowest)).where("k <= 3").drop("k")).distinct()
    rows = drawn_rows.select("lang", "text", F.pmod(F.xxhash64(F.lit(7), "h"), F.lit(5)).alias("part")).collect()
    rows.sort(key=lambda r: (r.lang, r.text))
    learn: dict[str, list[str]] = {}
    drawn = Counter(r.lang for r in rows)
    for r in rows:
        if r.part or drawn[r.lang] < 10:
            learn.setdefault(r.lang, []).append(r.text)
    model = train(learn or {k: [""] for k in sizes})
    held = [(r.lang, e) for r in rows if not r.part and len(r.text) >= 40 and (e := entropy(model, r.text)) is not None]
    model.limit = 1.25 * max(e.min() for _, e in held) if held else math.inf
    known_ones = [(model.languages.index(x), e) for x, e in held if x in model.languages]
    if known_ones:
        model.sharpness = min((0.5 * 2**i for i in range(9)), key=lambda s: sum(np.log(np.exp(-s * (e - e[j])).sum()) for j, e in known_ones))
    return model


def slices(column, size: int = 1_000_000) -> Iterator:
    """A text column cut into parts of about size bytes, so that only the words of one part are held at a time."""
    start, held = 0, 0
    for i, n in enumerate(pc.fill_null(pc.binary_length(column), 0).to_pylist()):
        if held and held + n > size:
            yield column.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < len(column):
        yield column.slice(start)


def scorer(held, batch_columns: tuple[str, ...], names: tuple[str, ...]):
    """mapInArrow kernel: batch_columns pass, then the prediction, score, cross-entropy and rejection under names."""

    def kernel(batches: Iterator):
        import pyarrow as pa

        model = held.value
        index: dict[str, int] = {}
        table = np.zeros((0, len(model.languages) + 1))
        def judged(texts: list[str | None]) -> Iterator[tuple[str, float, float | None, bool]]:
            nonlocal index, table
            words = [t.split() if t else [] for t in texts]
            if len(index) > CACHE:
                index, table = {}, table[:0]
            new = list({w for ws in words for w in ws if w not in index})
            if new:
                runs, owner = [], []
                for i, w in enumerate(new):
                    for r in letters(w):
                        runs.append(r)
                        owner.append(i)
                added = np.zeros((len(new), table.shape[1]))
                for at in range(0, len(runs), 20_000):
                    logs, n = model.score(runs[at : at + 20_000])
                    np.add.at(added, owner[at : at + 20_000], np.column_stack([logs, n]))
                index.update((w, i + len(table)) for i, w in enumerate(new))
                table = np.concatenate([table, added])
            for ws in words:
                total = table[np.fromiter(map(index.__getitem__, ws), np.int64, len(ws))].sum(0) if ws else np.zeros(table.shape[1])
                if not total[-1] or not model.languages:
                    yield "und", 0.0, None, True
                    continue
                e = -total[:-1] / total[-1]
                j = int(e.argmin())
                yield model.languages[j], float(1 / np.exp(-model.sharpness * (e - e[j])).sum()), float(e[j]), bool(e[j] > model.limit)

        for batch in batches:
            column, rows = batch.column(batch.schema.get_field_index("text")), []
            for some in slices(column):
                rows += judged(some.to_pylist())
            best, score, cross, out = map(list, zip(*rows, strict=True)) if rows else ([], [], [], [])
            yield pa.RecordBatch.from_arrays(
                [batch.column(batch.schema.get_field_index(c)) for c in batch_columns] + [pa.array(best, pa.string()), pa.array(score, pa.float64()), pa.array(cross, pa.float64()), pa.array(out, pa.bool_())],
                [*batch_columns, *names],
            )

    return kernel


def identify(docs: DataFrame, model: Model, keep: tuple[str, ...] = ("doc_id",), names: tuple[str, ...] = ("lang_pred", "score", "cross_entropy", "rejected")) -> DataFrame:
    """keep's columns with lang_pred, score (0 to 1), cross_entropy and rejected under names, a row for each row of docs.

    A text that is null, empty or without a letter gets `und`, score 0 and rejected; ties go to
    the first language by name. Other columns of docs are not read. Very long texts are scored whole.
    """
    held = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the sample
    kinds = (T.StringType(), T.DoubleType(), T.DoubleType(), T.BooleanType())
    out = T.StructType([*[docs.schema[c] for c in keep], *[T.StructField(n, k) for n, k in zip(names, kinds, strict=True)]])
    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(scorer(held, keep, names), out)


def accepted(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of docs that are not rejected, with the columns of docs."""
    names = tuple(f"_language_{i}" for i in range(4))
    return identify(docs, model, tuple(docs.columns), names).where(~F.col(names[3])).select(*docs.columns)


def training_part(docs: DataFrame) -> DataFrame:
    """The documents that may be learned from: crc32 of the id as text, mod 3, is not 1. A null id may not."""
    return docs.where(F.crc32(F.col("doc_id").cast("string")) % 3 != 1)
