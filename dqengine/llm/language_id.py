"""Language identification by interpolated Kneser-Ney models over characters.

For each language, n-grams of letters up to ``order`` are counted in a bounded sample of labelled texts; highest-order
counts are discounted, lower orders use the number of different characters before them.  All languages share one sorted
array of 64-bit n-gram hashes for each order, with a column of log probabilities for each language beside it, and one
of contexts with the weights left for shorter contexts.  A text is looked up by binary search, longest n-grams first,
whole and in one pass for all languages.

The prediction is the language of the lowest cross-entropy per character.  A share of the sample is left out of
counting; on it the score's temperature is fitted, and the ceilings of cross-entropy above which a text is rejected.
A ceiling is set for each language and range of text length, between what left-out texts of the language need (all but
``OWN_LOST`` of them lie below) and what texts of the other languages need that would go to this one if their own
were not known (all but ``FOREIGN_KEPT`` lie above).  So a language that was never learned is turned away at a known rate.

Defined cases: null texts and texts without a letter get ``und``, score 0 and are rejected; equal entropies go to the
language first in order; equal texts of a language are sampled once; without any labelled text every prediction
is ``und``; a very long text is looked up in slices, each with the letters before it; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import give_back, in_worker

UNKNOWN = "und"
PRIME = np.uint64(0x100000001B3)
RESULT = "lang_pred string, score double, entropy double, accepted boolean"
_LETTER: list[np.ndarray] = []


def letters(text: str) -> np.ndarray:
    """Code points of the lower-cased letters, every other run one space, with a space around."""
    if not _LETTER:
        _LETTER.append(np.array([chr(i).isalpha() for i in range(0x110000)]))
    points = np.frombuffer(text.lower().encode("utf-32-le", "replace"), "<u4")
    points = np.where(_LETTER[0][points], points, np.uint32(32))
    padded = np.concatenate([[np.uint32(32)], points, [np.uint32(32)]])
    keep = np.ones(len(padded), bool)
    keep[1:] = (padded[1:] != 32) | (padded[:-1] != 32)
    out = padded[keep]
    return out if len(out) > 1 else out[:0]


#: Characters of a slice of a very long text.
SLICE = 500_000


def slices(text: str, order: int) -> list[tuple[np.ndarray, int]]:
    """The letters of a text in slices, with how many characters at a slice's head are there as context only."""
    out: list[tuple[np.ndarray, int]] = []
    at, held = 0, np.zeros(0, np.uint32)
    while at < len(text):
        end = min(len(text), at + SLICE)
        inside = False
        if end < len(text):
            back = next((k for k in range(end, max(at, end - 1000), -1) if not text[k - 1].isalpha()), None)
            inside, end = back is None, back or end
        points = letters(text[at:end])
        at = end
        if not len(points):
            continue
        if inside:
            points = points[:-1]  # no space stands here
        if len(held):
            # the slice's leading space is the one before it, or none if a word was cut
            points = np.concatenate([held, points[1:]])
        skip = max(1, len(held))
        if len(points) > skip:
            out.append((points, skip))
        held = points[-(order - 1) :] if order > 1 else points[:0]
    return out


def joined(parts: list[np.ndarray], order: int) -> tuple[np.ndarray, np.ndarray]:
    """Texts one after another with ``order - 1`` spaces before each; and the place of each text's first character."""
    pad = np.full(order - 2, 32, np.uint32) if order > 2 else np.zeros(0, np.uint32)
    pieces, starts, at = [], [], 0
    for p in parts:
        pieces += [pad, p]
        starts.append(at + len(pad) + 1)
        at += len(pad) + len(p)
    return (np.concatenate(pieces) if pieces else np.zeros(0, np.uint32)), np.array(starts, np.int64)


def gram_hashes(points: np.ndarray, order: int) -> list[np.ndarray]:
    """For n = 1..order the hash of the n characters that end at each place (0 where too few stand before)."""
    from .order_minhash import mix

    out = []
    with np.errstate(over="ignore"):
        held = np.zeros(len(points), np.uint64)
        for n in range(1, order + 1):
            shifted = np.concatenate([np.zeros(1, np.uint64), held[:-1]]) if n > 1 else held
            held = mix(shifted * PRIME + points.astype(np.uint64) + np.uint64(n))
            held[: n - 1] = 0
            out.append(held)
    return out


def look_up(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.searchsorted(keys, wanted)
    at[at == len(keys)] = 0
    return at, keys[at] == wanted


@dataclass
class Model:
    languages: list[str]
    order: int
    alphabet: int
    keys: list[np.ndarray] = field(default_factory=list)
    values: list[np.ndarray] = field(default_factory=list)
    contexts: list[np.ndarray] = field(default_factory=list)
    weights: list[np.ndarray] = field(default_factory=list)
    temperature: float = 1.0
    ceilings: np.ndarray | None = None

    def entropies(self, texts: list[np.ndarray], skips: list[int] | None = None) -> np.ndarray:
        """Natural-log cross-entropy per character, texts by languages; ``skips``: characters at the head that are context."""
        lines = len(self.languages)
        out = np.zeros((len(texts), lines))
        live = [i for i, t in enumerate(texts) if len(t)]
        if not live:
            return out
        points, starts = joined([texts[i] for i in live], self.order)
        skip = np.array([skips[i] if skips else 1 for i in live])
        starts = starts + skip - 1
        sizes = np.array([len(texts[i]) for i in live]) - skip
        # places to be predicted: all of a text but its leading space
        which = np.repeat(np.arange(len(live)), sizes)
        place = np.arange(sizes.sum()) - np.repeat(np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.repeat(starts, sizes)
        hashes = gram_hashes(points, self.order)
        total = np.zeros((len(place), lines), np.float32)
        todo = np.arange(len(place))
        for n in range(self.order, 0, -1):
            at, hit = look_up(self.keys[n - 1], hashes[n - 1][place[todo]])
            total[todo[hit]] += self.values[n - 1][at[hit]]
            todo = todo[~hit]
            if not len(todo):
                break
            if n > 1:
                at, hit = look_up(self.contexts[n - 2], hashes[n - 2][place[todo] - 1])
                total[todo[hit]] += self.weights[n - 2][at[hit]]
            else:
                total[todo] += np.float32(-np.log(self.alphabet)) + self.weights[-1][0]
        sums = np.add.reduceat(total.astype(np.float64), np.concatenate([[0], np.cumsum(sizes)[:-1]]), axis=0)
        out[live] = -sums / sizes[:, None]
        return out

    def of_texts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(cross-entropies, characters predicted) of whole texts."""
        parts, owner = [], []
        for i, t in enumerate(texts):
            for part in slices(t, self.order):
                parts.append(part)
                owner.append(i)
        sums, sizes = np.zeros((len(texts), len(self.languages))), np.zeros(len(texts), np.int64)
        at = 0
        while at < len(parts):
            end, held = at, 0
            while end < len(parts) and (end == at or held + len(parts[end][0]) <= SLICE):
                held += len(parts[end][0])
                end += 1
            points, skips = zip(*parts[at:end])
            n = np.array([len(p) for p in points]) - np.array(skips)
            np.add.at(sums, owner[at:end], self.entropies(list(points), list(skips)) * n[:, None])
            np.add.at(sizes, owner[at:end], n)
            at = end
        return sums / np.maximum(sizes, 1)[:, None], sizes

    def ceiling(self, column: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """The highest cross-entropy accepted of texts of these languages and sizes."""
        return self.ceilings[column, np.searchsorted(LENGTHS, sizes, "right")]

    def scores(self, entropies: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Probability of the best language: texts count as at most 200 characters of evidence."""
        z = -entropies * self.temperature * np.minimum(sizes, 200)[:, None]
        z -= z.max(1, keepdims=True)
        e = np.exp(z)
        return (e / e.sum(1, keepdims=True)).max(1)


def fit(samples: dict[str, list[str]], order: int = 4, alphabet: int = 1 << 12) -> Model | None:
    """A model of the languages of ``samples``; every fifth text of each is used for calibration only."""
    languages = sorted(samples)
    if not languages:
        return None
    parts = {x: [p for p in map(letters, samples[x]) if len(p)] for x in languages}
    languages = [x for x in languages if parts[x]]
    if not languages:
        return None
    model = Model(languages, order, alphabet)
    counted = {x: [p for i, p in enumerate(parts[x]) if i % 5 != 4 or len(parts[x]) < 5] for x in languages}
    left_out = {x: [p for i, p in enumerate(parts[x]) if i % 5 == 4] or parts[x] for x in languages}
    tables = [_tables(counted[x], order) for x in languages]
    for n in range(1, order + 1):
        model.keys.append(np.unique(np.concatenate([t["grams"][n - 1] for t in tables])))
        model.contexts.append(np.unique(np.concatenate([t["grams"][n - 1] for t in tables])) if n < order else np.zeros(0, np.uint64))
    model.contexts.pop()
    size = len(languages)
    model.values = [np.zeros((len(k), size), np.float32) for k in model.keys]
    model.weights = [np.zeros((len(k), size), np.float32) for k in model.contexts]
    floor = np.zeros((1, size), np.float32)
    owners = {}
    for n in range(1, order + 1):
        grams, ctx, suffix = (np.concatenate([t[k][n - 1] for t in tables]) for k in ("grams", "ctx", "suffix"))
        _, first = np.unique(grams, return_index=True)
        owners[n] = (ctx[first], suffix[first])
    for col, t in enumerate(tables):
        for n in range(1, order + 1):
            grams, ctx, count = t["grams"][n - 1], t["ctx"][n - 1], t["counts"][n - 1].astype(np.float64)
            once, twice = np.count_nonzero(count == 1), np.count_nonzero(count == 2)
            discount = once / (once + 2 * twice) if once else 0.5
            names, group = np.unique(ctx, return_inverse=True)
            totals = np.bincount(group, count)
            left = discount * np.bincount(group) / totals
            all_ctx, all_suffix = owners[n]
            if n == 1:
                floor[0, col] = np.log(left[0])
                lower = np.full(len(model.keys[0]), 1.0 / alphabet)
                weight = np.full(len(lower), left[0])
            else:
                at, hit = look_up(names, all_ctx)
                weight = np.where(hit, left[at], 1.0)
                at, hit = look_up(model.keys[n - 2], all_suffix)
                lower = np.exp(model.values[n - 2][at, col].astype(np.float64))
                at, hit = look_up(names, model.contexts[n - 2])
                model.weights[n - 2][:, col] = np.where(hit, np.log(left[at]), 0.0)
            direct = np.zeros(len(lower))
            direct[np.searchsorted(model.keys[n - 1], grams)] = np.maximum(count - discount, 0) / totals[group]
            model.values[n - 1][:, col] = np.log(direct + weight * lower)
    model.weights.append(floor)
    _calibrate(model, left_out)
    return model


def _tables(parts: list[np.ndarray], order: int) -> dict[str, list[np.ndarray]]:
    """n-grams of one language with their contexts, suffixes, and Kneser-Ney counts."""
    points, _ = joined(parts, order)
    hashes = gram_hashes(points, order)
    out: dict[str, list[np.ndarray]] = {"grams": [], "ctx": [], "suffix": [], "counts": []}
    zero = np.zeros(1, np.uint64)
    at = np.arange(order - 1, len(points))
    for n in range(1, order + 1):
        grams, first, count = np.unique(hashes[n - 1][at], return_index=True, return_counts=True)
        if n < order:
            # how many different longer n-grams end in this one
            longer = np.unique(hashes[n][at], return_index=True)[1]
            tails, count = np.unique(hashes[n - 1][at[longer]], return_counts=True)
            assert len(tails) == len(grams)
        ends = at[first]
        out["grams"].append(grams)
        out["ctx"].append(hashes[n - 2][ends - 1] if n > 1 else np.repeat(zero, len(ends)))
        out["suffix"].append(hashes[n - 2][ends] if n > 1 else np.repeat(zero, len(ends)))
        out["counts"].append(count)
    return out


#: Lengths at which the ceilings change; each range is calibrated on texts cut to its first length (the last on whole ones).
LENGTHS = np.array([80, 250, 1000])
CUTS = (40, 120, 400, None)
#: Shares of left-out texts beyond the two ends, and how far from the own end to the other a ceiling lies.
OWN_LOST, FOREIGN_KEPT, TOWARDS_FOREIGN = 0.005, 0.005, 0.4
#: Above the own end by so much where no other language is known, or texts of both cannot be told apart.
SLACK = 0.25


def _calibrate(model: Model, left_out: dict[str, list[np.ndarray]], snippet: int = 120) -> None:
    """Temperature by likelihood on left-out snippets; ceilings from left-out texts of the own and of other languages."""
    lines = len(model.languages)
    texts = [p for x in model.languages for p in left_out[x]]
    truth = np.repeat(np.arange(lines), [len(left_out[x]) for x in model.languages])
    model.ceilings = np.zeros((lines, len(CUTS)))
    for k, cut in enumerate(CUTS):
        at = np.flatnonzero([cut is None or len(t) > cut for t in texts])
        at = at if len(at) else np.arange(len(texts))
        entropies = np.concatenate([model.entropies([texts[i][:cut] for i in at[b : b + 500]]) for b in range(0, len(at), 500)])
        own = truth[at]
        # as if a text's own language were not known
        blind = entropies.copy()
        blind[np.arange(len(at)), own] = np.inf
        other = blind.argmin(1)
        for col in range(lines):
            mine = entropies[own == col, col]
            low = float(np.quantile(mine, 1 - OWN_LOST)) if len(mine) else float(np.quantile(entropies.min(1), 1 - OWN_LOST))
            theirs = blind[(other == col) & (own != col), col] if lines > 1 else np.zeros(0)
            theirs = theirs if len(theirs) >= 20 else blind.min(1)[own != col] if lines > 1 else theirs
            high = float(np.quantile(theirs, FOREIGN_KEPT)) if len(theirs) else low
            model.ceilings[col, k] = low + max(SLACK, TOWARDS_FOREIGN * (high - low))
    entropies = model.entropies([t[:snippet] for t in texts])
    sizes = np.array([min(len(t), snippet) for t in texts])
    best = None
    for temperature in (0.05, 0.1, 0.2, 0.3, 0.5, 0.7, 1.0):
        z = -entropies * temperature * np.minimum(sizes, 200)[:, None]
        z -= z.max(1, keepdims=True)
        loss = float(np.mean(np.log(np.exp(z).sum(1)) - z[np.arange(len(truth)), truth]))
        if best is None or loss < best - 1e-6:
            best, model.temperature = loss, temperature


def sample_texts(df: DataFrame, lang: str, text: str, sample_chars: int, longest: int, most_languages: int) -> dict[str, list[str]]:
    """About ``sample_chars`` characters of each language, of those ``most_languages`` that have most: different texts
    whose digest is below a bound for the language."""
    labelled = df.filter(F.col(lang).isNotNull() & F.col(text).isNotNull() & (F.length(text) <= longest) & (F.length(text) > 0))
    sizes = labelled.groupBy(lang).agg(F.sum(F.length(text)).alias("chars")).orderBy(F.desc("chars"), lang).limit(most_languages).collect()
    if not sizes:
        return {}
    share = F.create_map(*(x for r in sizes for x in (F.lit(r[lang]), F.lit(min(1.0, sample_chars / r["chars"])))))
    drawn = labelled.withColumn("__draw", F.crc32(F.col(text).cast("binary")) / F.lit(float(1 << 32)))
    drawn = drawn.filter(F.col("__draw") < F.try_element_at(share, F.col(lang)))
    rows = drawn.groupBy(F.col(lang).alias("lang"), F.md5(F.col(text).cast("binary")).alias("digest")).agg(F.first(text).alias("text")).collect()
    out: dict[str, list[str]] = {}
    for r in sorted(rows, key=lambda r: (r["lang"], r["digest"])):
        out.setdefault(r["lang"], []).append(r["text"])
    return out


def train(
    df: DataFrame, learn: Column | None = None, lang: str = "lang", text: str = "text",
    order: int = 4, sample_chars: int = 1_500_000, longest: int = 200_000, most_languages: int = 200,
) -> Model | None:
    """A model of the labelled rows for which ``learn`` holds, from a sample of at most about ``sample_chars`` characters
    a language and ``most_languages`` languages (texts over ``longest`` characters are not sampled; all texts are predicted
    whole)."""
    model = fit(sample_texts(df.filter(learn) if learn is not None else df, lang, text, sample_chars, longest, most_languages), order)
    give_back()  # what training held, on the driver
    return model


def predict(df: DataFrame, model: Model | None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: its key as doc_id, and ``RESULT``."""
    shared = df.sparkSession.sparkContext.broadcast(model)

    def run(frames):
        import pyarrow as pa

        held = shared.value
        for frame in frames:
            keys, texts = frame.column(0), [t or "" for t in frame.column(1).to_pylist()]
            for begin, end in _slices(texts):
                n = end - begin
                if held is None:
                    pred, score, best, ok = [UNKNOWN] * n, np.zeros(n), np.zeros(n), np.zeros(n, bool)
                else:
                    entropies, sizes = held.of_texts(texts[begin:end])
                    col = entropies.argmin(1)
                    best = entropies.min(1)
                    known = sizes > 0
                    score = np.where(known, held.scores(entropies, sizes), 0.0)
                    ok = known & (best <= held.ceiling(col, sizes))
                    pred = [held.languages[c] if k else UNKNOWN for c, k in zip(col, known)]
                yield pa.RecordBatch.from_arrays(
                    [keys.slice(begin, n), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(best, pa.float64()), pa.array(ok, pa.bool_())],
                    ["doc_id", "lang_pred", "score", "entropy", "accepted"],
                )

    rows = df.select(df[key].alias("doc_id"), df[text])
    return rows.mapInArrow(in_worker("language_id", run), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, {RESULT}")


def _slices(texts: list[str]):
    from .tokens import batches

    return batches(texts, SLICE)


def not_learned(key: str = "doc_id") -> Column:
    """Rows held out of learning."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 3 == 1, F.lit(False))
