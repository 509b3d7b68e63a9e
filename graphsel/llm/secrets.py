"""Secret scans: fixed patterns, and character Markov models compared by log-likelihood ratio; built-in expressions only.

Two first-order Markov models over characters are trained from labelled samples: *random* (generated
keys in base 64 with either pair of signs, in letters and digits, and hexadecimal, seeded) and *ordinary*
(words of the corpus alone and as identifiers, paths, dates and version numbers join them, digits
included, and rules of one sign). A run of key characters is a secret when its mean log-likelihood
ratio per transition is above ``THRESHOLD``, whatever characters it holds. The models are a table of
fixed size, whatever the corpus.

Edge cases: a null text counts as empty and has no spans; equal starts sort by kind as listed; of a run
that touches spans of the fixed patterns the parts outside them are scored if they are long enough. A
corpus without a word is scored against the random sample alone (no ordinary transition was seen, so
smoothing decides). A column named like the made one gives way to it.
"""

from __future__ import annotations

from math import log

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsel.llm.columns import let, named, pack, running_sum, unpack
from graphsel.runtime import table

#: Patterns of the base scan by kind. A shorter match of `access` and `hex` can never hide a longer one, so
#: their least length stands in the pattern; `assign` needs its own check, as a short match uses up its text.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]+"""
ASSIGN_HEAD = r"""^(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "markov")
LEAST_VALUE = 12

LEAST_RUN = 16
RUN = rf"[A-Za-z0-9+/_=-]{{{LEAST_RUN},}}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
SIDE = len(ALPHABET) + 1
THRESHOLD = 0.0
#: Bounds of the labelled samples: random strings made, documents whose words are ordinary (of each slot of hashes the first), and
#: characters of each of these.
RANDOM_SAMPLE, ORDINARY_SAMPLE, ORDINARY_CHARS = 4096, 500, 1000
#: Words that names in programs, files and addresses are often made of, labelled ordinary beside the corpus's own; each is
#: joined with FOLLOWERS others.
COMMON = """
account action active address admin agent alert amount archive array asset audio author backup batch block board browser bucket buffer build
button cache calendar category channel check class click client cluster code color column comment commit common compact company config connect
content context control copy counter create current custom daily data database default delete deploy device digest direct display document domain
download driver edit email empty enable engine entry error event example export factory feature field file filter final folder format frame
function gateway global graph group handler hash header height history home host icon image import index input insert instance internal invoice
item job key label language large layout length level library license limit link list load local locale lock login manager map master member
memory merge message method metric mobile model module monitor month name network node number object offset option order origin output package
page parent password patch path payment people permission phone picture platform player plugin point policy port post prefix price primary
""".split()
FOLLOWERS = 12


def matches(text: Column, pattern: str) -> Column:
    """Leftmost non-overlapping matches of ``pattern`` as array<struct<start,end,found>>; code points, end exclusive."""

    def place(found: Column) -> Column:
        lengths = F.transform(found, lambda m: F.length(m).cast("long"))
        gaps = F.transform(F.slice(F.split(text, pattern), F.lit(1), F.size(found)), lambda p: F.length(p).cast("long"))
        ends = running_sum(F.zip_with(gaps, lengths, lambda g, n: g + n))
        return F.zip_with(found, ends, lambda m, e: F.struct((e - F.length(m)).alias("start"), e.alias("end"), m.alias("found")))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda f: F.when(F.size(f) == 0, F.array().cast("array<struct<start:bigint,end:bigint,found:string>>")).otherwise(place(f)))


def _classes(word: Column) -> Column:
    return F.transform(F.split(word, ""), lambda c: F.instr(F.lit(ALPHABET), c))


def _transitions(strings: DataFrame, kind: str) -> DataFrame:
    c = strings.select(_classes(F.col("s")).alias("c")).where(F.size("c") > 1)
    pairs = c.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("c") - 1), lambda i: F.get("c", i - 1) * SIDE + F.get("c", i))).alias("pair"))
    return pairs.groupBy("pair").agg(F.count("*").alias("n")).select(F.lit(kind).alias("kind"), "pair", "n")


def random_strings(spark: SparkSession, n: int, seed: str = "random") -> DataFrame:
    """``s``: labelled random strings, four of each seeded digest."""
    b64 = F.base64("b")
    seeds = spark.range(n).select(F.unhex(F.sha2(F.concat(F.lit(seed), "id").cast("binary"), 256)).alias("b"))
    forms = [b64, F.translate(b64, "+/=", "-_"), F.translate(b64, "+/=", ""), F.lower(F.hex("b"))]
    return seeds.select(F.explode(F.array(*forms)).alias("s"))


def ordinary_strings(pairs: DataFrame, seed: str = "ordinary") -> DataFrame:
    """``s``: labelled ordinary strings of words ``s`` and the words ``r`` after them, with digits from a hash of both."""
    low, next_ = F.lower("s"), F.lower("r")
    h = F.abs(F.xxhash64("s", "r", F.lit(seed)))

    def number(of: int, add: int = 0, wide: int = 1) -> Column:
        return F.lpad((h % of + add).cast("string"), wide, "0")

    year, month, day, clock = number(50, 1980), number(12, 1, 2), number(28, 1, 2), F.lpad((F.floor(h / 7) % 1000000).cast("string"), 6, "0")
    forms = [  # each pair is written in its words and in one of these ways
        F.initcap("s"), F.upper("s"), F.concat_ws("_", low, next_), F.concat(low, F.initcap("r")), F.concat(F.initcap("s"), F.initcap("r")), F.concat_ws("-", low, next_), F.concat_ws("_", F.upper("s"), F.upper("r")), F.concat(F.lit("/"), low, F.lit("/"), next_, F.lit("/")),
        F.concat_ws("_", low, year), F.concat_ws("-", low, year, month, day), F.concat_ws("-", year, month, day), F.concat(year, month, day, F.lit("_"), clock), F.concat_ws("_", F.upper("s"), F.concat(year, month, day), clock), F.concat(low, number(100)), F.concat_ws("-", low, F.lit("v"), number(10), next_), F.concat_ws("=", low, number(1000)),
        *[F.when(h % 40 == k, F.repeat(F.lit(sign), 24)) for k, sign in enumerate("-=_/+")],
    ]
    one = F.get(F.array(*forms), (F.floor(h / 11) % len(forms)).cast("int"))
    return pairs.select(F.explode(F.filter(F.array(low, one), lambda x: x.isNotNull())).alias("s"))


def word_pairs(texts: DataFrame, column: str = "t") -> DataFrame:
    """``s, r``: each word of a text and the one after it."""
    found = texts.select(F.regexp_extract_all(column, F.lit("[A-Za-z]{2,}"), F.lit(0)).alias("w")).where(F.size("w") > 0)
    pairs = found.select(F.explode(F.arrays_zip(F.col("w").alias("s"), F.slice("w", F.lit(2), F.size("w")).alias("r"))).alias("p"))
    return pairs.select("p.s", F.coalesce("p.r", F.lit("end")).alias("r"))


def train(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> list[float]:
    """Log-likelihood ratios (random over ordinary) of all ``SIDE**2`` transitions, each model smoothed by one."""
    hashed = docs.select(F.xxhash64(F.col(doc_id), F.col(text)).alias("h"), F.substring(F.coalesce(F.col(text), F.lit("")), 1, ORDINARY_CHARS).alias("t"))
    sample = hashed.groupBy(F.pmod("h", F.lit(ORDINARY_SAMPLE)).alias("slot")).agg(F.min(F.struct("h", "t")).alias("first")).select("first.t")
    counts = {"random": [1] * SIDE**2, "ordinary": [1] * SIDE**2}
    random = random_strings(docs.sparkSession, RANDOM_SAMPLE)
    words = docs.sparkSession.range(len(COMMON) * FOLLOWERS).select(F.col("id"), F.split(F.lit(" ".join(COMMON)), " ").alias("w"))
    common = words.select(F.get("w", (F.col("id") % len(COMMON)).cast("int")).alias("s"), F.get("w", F.pmod(F.xxhash64("id"), F.lit(len(COMMON))).cast("int")).alias("r"))
    ordinary = ordinary_strings(word_pairs(sample).union(common))
    for kind, pair, n in _transitions(random, "random").union(_transitions(ordinary, "ordinary")).collect():  # at most 2 * SIDE**2 rows
        counts[kind][pair] += n
    return _log_ratio(counts["random"], counts["ordinary"])


def _log_ratio(random: list[int], ordinary: list[int]) -> list[float]:
    def conditional(n: list[int]) -> list[float]:
        rows = [sum(n[k : k + SIDE]) for k in range(0, SIDE**2, SIDE)]
        return [log(x / rows[k // SIDE]) for k, x in enumerate(n)]

    return [a - b for a, b in zip(conditional(random), conditional(ordinary), strict=True)]


def score(word: Column, model: list[float]) -> Column:
    """Mean log-likelihood ratio per transition; at least two characters."""
    ratios = F.split(F.lit(",".join(f"{x:.6f}" for x in model)), ",").cast("array<double>")

    def total(c: Column) -> Column:
        steps = F.sequence(F.lit(1), F.size(c) - 1)
        return F.aggregate(steps, F.lit(0.0), lambda acc, i: acc + F.get(ratios, F.get(c, i - 1) * SIDE + F.get(c, i))) / (F.size(c) - 1)

    return let(_classes(word), total)


def _outside(run: Column, base: Column) -> Column:
    """The parts of a run that no base span covers, if they are long enough; spans are sorted by their starts."""
    long_enough = lambda p: p.end - p.start >= LEAST_RUN

    def parts(touched: Column) -> Column:
        def part(k: Column) -> Column:
            before = F.array_max(F.transform(F.slice(touched, F.lit(1), k), lambda t: t.end))
            start = F.when(k == 0, run.start).otherwise(F.greatest(run.start, before))
            end = F.when(k == F.size(touched), run.end).otherwise(F.least(run.end, F.get(touched, k).start))
            return F.struct(start.alias("start"), end.alias("end"), F.substring(run.found, (start - run.start + 1).cast("int"), F.greatest(end - start, F.lit(0)).cast("int")).alias("found"))

        return F.filter(F.transform(F.sequence(F.lit(0), F.size(touched)), part), long_enough)

    return let(F.filter(base, lambda t: (t.start < run.end) & (run.start < t.end)), lambda t: F.when(F.size(t) == 0, F.array(run)).otherwise(parts(t)))


def scan(docs: DataFrame, model: list[float], text: str = "text", name: str = "secret_spans") -> DataFrame:
    """``docs`` with ``name``: array<struct<start,rank,end,kind>> in order of start and kind."""

    def kind(found: Column, k: int) -> Column:
        return F.transform(found, lambda m: F.struct(m.start.alias("start"), F.lit(k).alias("rank"), m.end.alias("end"), F.lit(KINDS[k]).alias("kind")))

    body = F.col("body")
    assign = F.filter(matches(body, ASSIGN), lambda m: F.length(F.regexp_replace(m.found, ASSIGN_HEAD, "")) >= LEAST_VALUE)
    out = docs.select(pack(docs).alias("row"), F.coalesce(named(text), F.lit("")).alias("body"))
    out = out.withColumn("base", F.array_sort(F.concat(kind(assign, 0), kind(matches(body, ACCESS), 1), kind(matches(body, HEX), 2))))
    out = out.select("row", "base", matches(body, RUN).alias("runs"))
    free = F.flatten(F.transform("runs", lambda m: _outside(m, F.col("base"))))
    random = F.filter(free, lambda m: score(m.found, model) > THRESHOLD)
    out = out.select("row", F.array_sort(F.concat("base", kind(random, 3))).alias("spans"))
    return out.select(*unpack("row", docs.columns, {name: F.col("spans")}))


def spans_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s.kind, s.start, s.end)), ",")


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = scan(docs, train(docs))

    def number(k: int) -> Column:
        return F.size(F.filter("secret_spans", lambda s: s.rank == k)).cast("long").alias(f"n_{KINDS[k]}")

    base = spans_text(F.filter("secret_spans", lambda s: s.rank < 3))
    return out.select("doc_id", number(0), number(1), number(2), F.sha2(base, 256).alias("base_sha256"), spans_text(F.col("secret_spans")).alias("spans"), number(3))
