"""Language identification by cross-parsing entropy.

Of the labelled text of each language, a bounded sample is turned into a suffix automaton. A text is
then cut greedily into the longest phrases that occur in a language's sample (a character that does
not occur is a phrase by itself); the language that needs the fewest phrases per character wins.

Every character of any sample has a symbol of its own. The automata become one sparse table: the cells of
a state lie at its place plus the symbol, between those of other states, and name their owner, so the
size follows the sample and not the alphabet. A step without a cell leaves the sample and leads to the
state of the single character. Texts are parsed in segments of ``SEGMENT`` characters, all languages and
many segments at a time; then each segment is entered again in the state that the one before it ended
in, until both parses meet, so phrases that span segments count once. The work runs in numpy and is
linear in the text but for phrases of many segments.

Edge cases: a null text or one without letters is ``und`` with score 0; ties go to the language that
comes first by name; with no labelled text at all every text is ``und``; a kept column that has the name
of a predicted one gives way to it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.columns import named
from graphsel.llm.worker import held, small_batches
from graphsel.runtime import table

#: Bounds of the labelled sample of one language: documents (first by hash of their text) and characters of all of them.
SAMPLE_DOCS, SAMPLE_CHARS, SAMPLE_EACH = 200, 30_000, 400
SEGMENT = 256
#: Segments parsed at once in a Python worker.
LANES = 8192
UNKNOWN = "und"
#: A text is of a learned language up to this part of the way from the median phrases per character of its held-out texts
#: to 1, and ``SHORT`` phrases more, which matter to texts of a few dozen characters.
WAY, SHORT = 0.28, 24


def suffix_automaton(symbols: list[int]) -> list[dict[int, int]]:
    """Transitions of the suffix automaton of a sequence; every path from state 0 spells a factor of it."""
    steps: list[dict[int, int]] = [{}]
    link, length, last = [-1], [0], 0
    for c in symbols:
        state = len(steps)
        steps.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and c not in steps[p]:
            steps[p][c] = state
            p = link[p]
        if p >= 0:
            q = steps[p][c]
            if length[p] + 1 == length[q]:
                link[state] = q
            else:
                clone = len(steps)
                steps.append(dict(steps[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                while p >= 0 and steps[p].get(c) == q:
                    steps[p][c] = clone
                    p = link[p]
                link[q] = link[state] = clone
        last = state
    return steps


def _places(steps: list[dict[int, int]], size: int) -> list[int]:
    """A place below ``size`` for each state, no two alike and none 0, such that no two steps share the cell at place plus symbol."""
    used, taken, places = set(), {0}, [0] * len(steps)
    for k in sorted(range(len(steps)), key=lambda k: (-len(steps[k]), k)):
        at = k * 2654435761 % size
        while at in taken or any(at + c in used for c in steps[k]):
            at = (at * 1103515245 + 12345) % size
            if at == k * 2654435761 % size:  # the generator has gone through all places
                return _places(steps, 2 * size)
        taken.add(at)
        used.update(at + c for c in steps[k])
        places[k] = at
    return places


class Model:
    """Languages, the symbols of their samples, and the automata as one sparse table."""

    def __init__(self, samples: dict[str, list[str]]):
        self.languages = sorted(samples)
        whole = {k: "\n".join(samples[k]).lower() for k in self.languages}
        joined = {k: t[:SAMPLE_CHARS] for k, t in whole.items()}
        self._held_out = {k: t[SAMPLE_CHARS:] for k, t in whole.items()}
        self.symbols = {ord(c): k + 1 for k, c in enumerate(sorted(set("".join(joined.values()))))}
        n_symbols = len(self.symbols) + 1
        cells, self.base, roots = [], [], []
        for text in joined.values():
            steps = suffix_automaton([self.symbols[ord(c)] for c in text])
            places = _places(steps, 1 << (2 * sum(map(len, steps)) + 1).bit_length())
            base = sum(map(len, cells))
            own = np.full(max(places) + n_symbols, -1, np.int64)
            for k, d in enumerate(steps):
                for c, t in d.items():
                    own[places[k] + c] = (base + places[k]) << 32 | (base + places[t])
            root = np.full(n_symbols, base, np.int64)  # place 0 has no cells: it stands after a character that the sample lacks, and at the start
            for c, t in steps[0].items():
                root[c] = base + places[t]
            self.base.append(base)
            cells.append(own)
            roots.append(root)
        self.cells = np.concatenate(cells) if cells else np.zeros(0, np.int64)
        self.roots = np.array(roots, np.int64).reshape(-1, n_symbols)

    def bounds(self, samples: dict[str, list[str]]) -> np.ndarray:
        """Most phrases per character of a long text of each language, from texts that the automata have not seen.

        They are what the sample is too long for; where that is less than a tenth of a sample, a model of its first half parses the second.
        """
        out = []
        for k, lang in enumerate(self.languages):
            model, at, text = self, k, self._held_out[lang]
            if len(text) < SAMPLE_CHARS // 10:
                own = "\n".join(samples[lang])
                model, at, text = Model({lang: [own[: len(own) // 2]]}), 0, own[len(own) // 2 :].lower()
            codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
            starts = np.append(np.arange(0, max(1, len(text) - SAMPLE_EACH // 2), SAMPLE_EACH), len(text))
            rates = phrases(codes, starts, model.dense())[:, at] / np.maximum(np.diff(starts), 1)
            usual = float(np.median(rates)) if len(text) else 1.0
            out.append(usual + WAY * (1 - usual))
        return np.array(out)

    def dense(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Cells of ``owner << 32 | next``, the state after each single symbol, the place where each language starts, and symbols by code point."""
        points = np.zeros(0x110001, np.int32)
        for p, s in self.symbols.items():
            points[p] = s
        return self.cells, self.roots, np.array(self.base, np.int64), points


def phrases(codes: np.ndarray, starts: np.ndarray, model: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]) -> np.ndarray:
    """Phrases per document and language; ``codes`` are the code points of all documents, cut at ``starts``."""
    cells, roots, base, points = model
    symbols = points[np.minimum(codes, 0x110000)]
    n = np.diff(starts)
    segments = -(-n // SEGMENT)
    doc = np.repeat(np.arange(len(n)), segments)
    first = np.cumsum(segments) - segments
    number = np.arange(len(doc)) - np.repeat(first, segments)
    at = np.repeat(starts[:-1], segments) + number * SEGMENT
    size = np.minimum(SEGMENT, np.repeat(starts[1:], segments) - at)
    counts, ends = np.zeros((len(base), len(doc)), np.int64), np.zeros((len(base), len(doc)), np.int64)
    order = np.argsort(-size, kind="stable")
    symbols = np.concatenate([symbols, np.zeros(SEGMENT, np.int32)])
    for k in range(0, len(order), LANES):
        own = order[k : k + LANES]
        rest, from_ = size[own], at[own]
        state = np.repeat(base[:, None], len(own), 1)
        count = np.zeros((len(base), len(own)), np.int32)
        grid = np.ascontiguousarray(symbols[from_[:, None] + np.arange(rest[0])].T)
        live = np.searchsorted(-rest, -np.arange(rest[0]), "left")
        for step in range(rest[0]):
            m = live[step]
            now, c = state[:, :m], grid[step, :m]
            v = cells[now + c]
            left = (v >> 32) != now
            count[:, :m] += left
            state[:, :m] = np.where(left, roots[:, c], v & 0xFFFFFFFF)
        counts[:, own], ends[:, own] = count, state
    lang, seg = (x.reshape(-1) for x in np.meshgrid(np.arange(len(base)), np.flatnonzero(number > 0), indexing="ij"))
    more = np.zeros_like(counts)
    last = np.append(number[1:] == 0, True) if len(number) else np.zeros(0, bool)
    while len(seg):
        moved = [_enter(symbols, (cells, roots, base), lang[k : k + LANES], seg[k : k + LANES], at, size, ends[lang[k : k + LANES], seg[k : k + LANES] - 1], more, ends) for k in range(0, len(seg), LANES)]
        moved = np.concatenate(moved) & ~last[seg]
        lang, seg = lang[moved], seg[moved] + 1  # what follows a segment that ends in another state is entered again
    out = np.zeros((len(n), len(base)))
    for k in range(len(base)):
        out[:, k] = np.bincount(doc, counts[k] + more[k], len(n))
    return out


def _enter(symbols: np.ndarray, model: tuple[np.ndarray, np.ndarray, np.ndarray], lang: np.ndarray, seg: np.ndarray, at: np.ndarray, size: np.ndarray, entry: np.ndarray, more: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Parse segments from the state they are entered in, beside a parse from the start, until both are in one state.

    ``more`` gets by how many phrases the two differ, ``ends`` the state where they never meet; returns which ends are new.
    """
    cells, roots, base = model
    new = np.zeros(len(seg), bool)
    alone, entered, extra = base[lang], entry.copy(), np.zeros(len(seg), np.int64)
    k, step = np.arange(len(seg)), 0
    while len(k):
        c, row = symbols[at[seg[k]] + step], lang[k]
        for state, sign in ((alone, -1), (entered, 1)):
            now = state[k]
            v = cells[now + c]
            left = (v >> 32) != now
            extra[k] += sign * left
            state[k] = np.where(left, roots[row, c], v & 0xFFFFFFFF)
        step += 1
        met = alone[k] == entered[k]
        over = k[~met & (size[seg[k]] == step)]
        new[over] = ends[lang[over], seg[over]] != entered[over]
        ends[lang[over], seg[over]] = entered[over]
        k = k[~met & (size[seg[k]] > step)]
    more[lang, seg] = extra
    return new


def _predict(shared: _Shared, texts_too: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model: Model = shared.value
        cells = held(("language", shared.id), model.dense)
        for batch in batches:
            for k in range(0, batch.num_rows, 500):
                part = batch.slice(k, 500)
                texts = [(t or "").lower() for t in part.column("text").to_pylist()]
                lettered = np.array([any(map(str.isalpha, t)) for t in texts], bool)
                codes = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
                starts = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
                size = np.maximum(np.diff(starts), 1)
                if model.languages:
                    per = phrases(codes, starts, cells) / size[:, None]
                    best = per.argmin(1)
                    low = per[np.arange(len(texts)), best]
                    sure = np.exp(-size.clip(1, 400)[:, None] * (per - low[:, None]))
                    score = 1 / sure.sum(1)
                    names = [model.languages[b] if ok else UNKNOWN for b, ok in zip(best, lettered, strict=True)]
                    fits = lettered & (low * size <= model.most[best] * size + SHORT)
                    score, low = np.where(lettered, score, 0.0), np.where(lettered, low, 1.0)
                else:
                    names, score, low = [UNKNOWN] * len(texts), np.zeros(len(texts)), np.ones(len(texts))
                    fits = np.zeros(len(texts), bool)
                made = [pa.array(names, pa.string()), pa.array(score), pa.array(low), pa.array(fits)]
                own = ["id", "text"] if texts_too else ["id"]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in own), *made], [*own, "lang", "score", "per", "fits"])

    return rows


def fit(labelled: DataFrame, text: str = "text", lang: str = "lang") -> Model:
    """Learn from a bounded sample of each language's labelled text: at most SAMPLE_DOCS documents, SAMPLE_EACH characters of each."""
    rows = labelled.where(F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).alias("lang"), F.xxhash64(text).alias("h"), F.substring(F.col(text), 1, SAMPLE_EACH).alias("t"))
    slots = rows.groupBy("lang", F.pmod("h", F.lit(SAMPLE_DOCS)).alias("slot")).agg(F.min(F.struct("h", "t")).alias("first"))
    samples: dict[str, list[str]] = {}
    for r in slots.select("lang", "slot", "first.t").orderBy("lang", "slot").collect():  # languages x SAMPLE_DOCS rows
        samples.setdefault(r["lang"], []).append(r["t"])
    model = Model(samples)
    model.most = model.bounds(samples)
    return model


#: Columns that :func:`predict` adds.
MADE = ("lang_pred", "score", "phrases_per_char", "fits")


def predict(docs: DataFrame, model: Model, keep: list[str], text: str = "text", made: tuple[str, str, str, str] = MADE) -> DataFrame:
    """The kept columns with ``lang_pred, score, phrases_per_char`` for every whole text, and whether it ``fits`` a learned language at all.

    A text goes to Python once and comes back only if it is kept.
    """
    small_batches(docs.sparkSession)
    taken = {m.lower() for m in made}
    keep = [c for c in keep if c.lower() not in taken]
    rest, back = [c for c in keep if c != text], text in keep
    inner = docs.select(F.struct(F.lit(0).alias("_0"), *[named(c).alias(f"c{k}") for k, c in enumerate(rest)]).alias("id"), named(text).alias("text"))
    kind = dict(inner.dtypes)["id"]
    shared = _Shared(docs.sparkSession.sparkContext.broadcast(model))
    out = inner.mapInArrow(_predict(shared, back), f"id {kind}, {'text string, ' if back else ''}lang string, score double, per double, fits boolean")
    at = {c: F.col("id").getField(f"c{k}") for k, c in enumerate(rest)} | {text: F.col("text") if back else None}
    return out.select(*[at[c].alias(c) for c in keep], *[F.col(c).alias(m) for c, m in zip(("lang", "score", "per", "fits"), made, strict=True)])


class _Shared:
    """A broadcast with a name by which workers keep what they build from it."""

    def __init__(self, broadcast):
        self.broadcast, self.id = broadcast, broadcast._jbroadcast.id()

    @property
    def value(self) -> Model:
        return self.broadcast.value

    def __getstate__(self):
        return {"broadcast": self.broadcast, "id": self.id}


def fold(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = fit(docs.where(fold(F.col("doc_id")) != 2))
    out = predict(docs, model, ["doc_id"])
    return out.select("doc_id", (fold(F.col("doc_id")) == 2).alias("held_out"), "lang_pred", "score", "phrases_per_char")
