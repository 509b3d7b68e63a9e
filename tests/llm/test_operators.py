"""Each operator against brute force on small tables with nulls, empty and long texts, ties, repeats and clashing columns."""

from __future__ import annotations

import base64
import hashlib
import random
import re
import struct
from collections import Counter

import numpy as np
from graphsel import _tokenizer_assets
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from graphsel.llm import bpe, chunks, dart, fingerprints, language, mixing, secrets, units, vectors, warc
from graphsel.llm.components import connected_components
from graphsel.llm.sieve import sieve

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"
RND = random.Random(11)
VOCAB = ["".join(RND.choice("abcdefghijklmnoprstuvwz") for _ in range(RND.randint(2, 8))) for _ in range(400)]


def prose(n: int, rnd: random.Random) -> str:
    words = [rnd.choice(VOCAB) for _ in range(n)]
    return "".join(w + (".\n" if k % 11 == 10 else " ") for k, w in enumerate(words)).strip()


def corpus() -> list[tuple]:
    rnd = random.Random(5)
    texts: list[str | None] = [prose(rnd.randint(5, 120), rnd) for _ in range(60)]
    texts[3] = texts[4] = texts[5]
    words = texts[7].split(" ") + prose(80, rnd).split(" ")
    texts[7] = " ".join(words)
    texts[8] = " ".join([*words[:-1], "changed"])
    texts[10], texts[11], texts[12], texts[13] = None, "", " \n\t ", "one two"
    texts[14] = prose(5000, rnd)
    texts[15] = "a" * 20000
    return [(k, t, "en", ["b", "a", None][k % 3], len(t or "")) for k, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = corpus()
    return spark.createDataFrame([*rows, rows[20], (None, "a null id", None, None, 9)], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def shingles(text: str | None) -> Counter:
    w = (text or "").lower().split()
    return Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter()


def test_fingerprints_follow_likeness(spark, docs, empty):
    rows = fingerprints.with_next(fingerprints.add_fingerprint(docs.where("doc_id is not null").dropDuplicates(), "text", "fp"), "doc_id", ["text", "fp"])
    out = rows.select("doc_id", "text", "next_text", "fp", fingerprints.likeness(F.col("fp"), F.col("next_fp")).alias("j")).collect()
    by_id = {r["doc_id"]: r for r in out}
    assert len(out) == 60
    assert by_id[0]["next_text"] == by_id[59]["text"]
    for r in out:
        if r["doc_id"]:
            assert r["next_text"] == by_id[r["doc_id"] - 1]["text"]
        a, b = set(shingles(r["text"])), set(shingles(r["next_text"]))
        true = len(a & b) / len(a | b) if a | b else 1.0
        assert abs(true - r["j"]) < 0.15
    assert by_id[5]["fp"] == by_id[4]["fp"] and by_id[5]["j"] == 1.0
    assert by_id[11]["fp"] == [] and by_id[12]["j"] == 1.0 and by_id[11]["j"] == 1.0
    assert fingerprints.fingerprint_documents(empty).count() == 0
    assert "fingerprint" in fingerprints.fingerprint_documents(docs.withColumn("words", F.lit(1))).columns


def test_next_document_across_buckets(spark, monkeypatch):
    monkeypatch.setattr(fingerprints, "BUCKET_ROWS", 7)
    ids = random.Random(2).sample(range(10_000), 200)
    df = spark.createDataFrame([(i, str(i)) for i in ids], "k bigint, v string")
    got = {r["k"]: r["next_v"] for r in fingerprints.with_next(df, "k", ["v"]).collect()}
    order = sorted(ids, reverse=True)
    assert got == {k: str(order[(i + 1) % len(order)]) for i, k in enumerate(order)}


def test_secrets(spark, docs, empty):
    rnd = random.Random(1)
    key = "".join(rnd.choice("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789") for _ in range(40))
    texts = [f'x password = "hunter2hunter2" é AKIAABCDEFGHIJKLMN {"ab12" * 5} end', "token:short secret: 0123456789abcdef0", f"the value {key} here", "plain words thisisaverylongidentifiername snake_case_identifier_name", None, "", "token: password: abcdefghijklmnop"]
    model = secrets.train(docs)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    out = {r["doc_id"]: r["s"] for r in secrets.scan(df, model).select("doc_id", secrets.spans_text(F.col("secret_spans")).alias("s")).collect()}

    def base(t: str) -> list[tuple[int, str, int]]:
        a = [(m.start(), "assign", m.end()) for m in re.finditer(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t) if len(m[1]) >= 12]
        b = [(m.start(), "access", m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 18]
        return a + b + [(m.start(), "hex", m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 16]

    for k, t in enumerate(texts):
        want = {f"{kind}:{a}:{e}" for a, kind, e in base(t or "")}
        got = set(filter(None, out[k].split(",")))
        assert want == {s for s in got if not s.startswith("markov")}, k
    assert out[2] == f"markov:10:{10 + len(key)}"
    assert out[3] == out[4] == out[5] == ""
    assert secrets.scan(empty, secrets.train(empty)).count() == 0


def test_secret_models_tell_random_from_words(spark, docs):
    """Held-out labelled strings: precision and recall, with and without digits."""
    model, rnd = secrets.train(docs), random.Random(3)
    letters = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ"
    strings = [("r", "".join(rnd.choice(letters + "0123456789") for _ in range(32))) for _ in range(100)] + [("r", "".join(rnd.choice(letters) for _ in range(32))) for _ in range(50)]
    strings += [("w", "_".join(rnd.choice(VOCAB) for _ in range(5))) for _ in range(60)] + [("w", f"{rnd.choice(VOCAB)}_{rnd.choice(VOCAB)}-{rnd.randint(1990, 2029)}-{rnd.randint(10, 12)}-{rnd.randint(10, 28)}") for _ in range(40)]
    strings += [("w", n) for n in ("config_backup_2024_final", "report-2024-01-15-summary", "IMG_20240115_093012", "application_settings_manager", "-" * 40, "=" * 40, "/usr/local/share/library")]
    df = spark.createDataFrame(strings, "k string, s string").select("k", secrets.score(F.col("s"), model).alias("x")).collect()
    found = [r["k"] for r in df if r["x"] > secrets.THRESHOLD]
    assert found.count("r") / len(found) >= 0.97 and found.count("r") / 150 >= 0.97


def test_parts_of_runs_beside_fixed_spans(spark, docs):
    rnd = random.Random(9)
    key = "".join(rnd.choice("ghijklmnopqrstuvwxyzGHIJKLMNOPQRSTUVWXYZ") for _ in range(24))
    hexa = "0123456789abcdef" * 2
    rows = [(1, f"{key}{hexa}{key}", "kept"), (2, f"{hexa}{key[:10]}", "kept")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, secret_spans string")
    out = secrets.scan(df.withColumn("base", F.lit(1)).withColumn("runs", F.lit(2)), secrets.train(docs))
    assert out.columns == ["doc_id", "text", "secret_spans", "base", "runs"]
    got = {r["doc_id"]: r["s"] for r in out.select("doc_id", secrets.spans_text(F.col("secret_spans")).alias("s")).collect()}
    assert got == {1: "markov:0:24,hex:24:56,markov:56:80", 2: "hex:0:32"}


def test_mixing(spark, docs, empty):
    text = F.coalesce("text", F.lit(""))
    rows = mixing.mix(docs, mixing.n_words(text), mixing.quality(text)).collect()
    assert len(rows) == docs.count()
    size, taken, target = Counter(), Counter(), {}
    for r in rows:
        assert r["mix_size"] == len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")) and 0 <= r["mix_taken"] <= 2 * r["mix_size"]
        size[r["source"]] += r["mix_size"]
        taken[r["source"]] += r["mix_taken"]
        target[r["source"]] = r["mix_target"]
    names = sorted(size, key=lambda s: (s is None, s or ""))
    weight = {n: (3, 1, 2)[k % 3] for k, n in enumerate(names)}
    full: set = set()
    while True:
        free = 1.5 * sum(size.values()) - sum(2 * size[n] for n in full)
        want = {n: 2 * size[n] if n in full else free * weight[n] / sum(weight[m] for m in names if m not in full) for n in names}
        over = {n for n in names if want[n] > 2 * size[n] + 1e-9}
        if not over:
            break
        full |= over
    largest = max(r["mix_size"] for r in rows)
    for n in names:
        assert target[n] == pytest.approx(want[n])
        assert abs(taken[n] - want[n]) <= largest
    again = mixing.mix(docs.repartition(7), mixing.n_words(text), mixing.quality(text)).collect()
    assert Counter((r["doc_id"], r["mix_taken"]) for r in rows) == Counter((r["doc_id"], r["mix_taken"]) for r in again)
    assert mixing.mix(empty, mixing.n_words(text), mixing.quality(text)).count() == 0
    clash = mixing.mix(docs.withColumn("mix_size", F.lit(1)).withColumn("mix_key", F.lit(2)), mixing.n_words(text), mixing.quality(text))
    assert Counter((r["doc_id"], r["mix_taken"], r["mix_key"]) for r in clash.collect()) == Counter((r["doc_id"], r["mix_taken"], 2) for r in rows)


def later_passages(texts: list[tuple[int, str]]) -> dict[int, list[int]]:
    """Places of the units that go, by document: repeats of earlier units in runs of LEAST_WORDS words."""
    own = {}
    for i, t in sorted(set(texts)):
        forms = (" ".join(re.sub(r"[\W_]+", " ", u.lower()).split()) for u in re.split(r"(?<=\n)|(?<=[.!?,;:][ \t])", t))
        own[i, t] = [n for n in forms if n]
    seen: set[str] = set()
    out: dict[int, list[int]] = {}
    for (i, _), forms in own.items():
        run: list[int] = []
        for place, n in enumerate([*forms, None]):
            if n in seen:
                run.append(place)
                continue
            if sum(len(forms[k].split()) for k in run) >= units.LEAST_WORDS:
                out.setdefault(i, []).extend(run)
            run = []
            seen.add(n)
        seen.discard(None)
    return out


def test_units(spark, docs, empty):
    rnd = random.Random(21)
    shared = "Short. Ones, two: " * 3 + prose(70, rnd) + "\n" + "ab! cd! " * 20
    more = [(100, prose(30, rnd) + ".\n" + shared + "\nend here"), (101, shared), (102, "x y.\n" + shared), (103, prose(20, rnd)), (104, "Short. Ones, two: only")]
    rows = docs.unionByName(spark.createDataFrame([(i, t, "en", "a", 0) for i, t in more], SCHEMA))
    got: dict[int, list[int]] = {}
    for r in units.repeated_units(rows).collect():
        got.setdefault(r["id"], []).append(r["place"])
    want = later_passages([(r["doc_id"] if r["doc_id"] is not None else -1, r["text"] or "") for r in rows.collect()])
    assert {i: sorted(p) for i, p in got.items()} == want and {101, 102} <= set(want) and not {103, 104} & set(want)
    clash = rows.withColumn("removed", F.lit(1)).withColumn("row", F.lit(2)).withColumn("id", F.lit(3))
    out = units.without_repeats(clash).collect()
    assert len(out) == rows.count() and clash.columns == units.without_repeats(clash).columns
    clean = {r["doc_id"]: r for r in out}
    assert clean[101]["text"] == "" and clean[102]["text"] == "x y.\n" and clean[104]["text"] == more[4][1] and clean[102]["row"] == 2
    assert all(a < b for r in out for a, b in r["removed"] or [])
    assert units.without_repeats(empty).count() == 0


def test_line_chunks(spark, empty):
    rnd = random.Random(9)
    lines = [" ".join(rnd.choice(VOCAB) for _ in range(6)) for _ in range(400)]
    shared = lines[:30]
    rows = [(k, "\n".join([*lines[40 + 10 * k : 50 + 10 * k], *shared, *lines[200 + 10 * k : 205 + 10 * k]])) for k in range(6)] + [(6, None), (7, ""), (8, "single"), (9, "\n\n")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    out = {r["doc_id"]: r for r in chunks.without_repeats(df.withColumn("place", F.lit(1)).withColumn("row", F.lit(1))).collect()}
    assert out[0]["text"] == rows[0][1] and not out[0]["removed_lines"]
    for k in range(1, 6):
        left = rows[k][1].split("\n")
        for s in reversed(out[k]["removed_lines"]):
            assert s["n_lines"] >= 2
            part = "\n".join(left[s["first_line"] : s["first_line"] + s["n_lines"]])
            assert any(part in (rows[j][1] or "") for j in range(k))
            del left[s["first_line"] : s["first_line"] + s["n_lines"]]
        assert "\n".join(left) == out[k]["text"]
        assert sum(s["n_lines"] for s in out[k]["removed_lines"]) >= 15
    assert out[6]["text"] is None and out[7]["text"] == "" and out[8]["text"] == "single"
    assert chunks.without_repeats(empty).count() == 0


def line_spans(lines: list[str]) -> set[tuple[int, int]]:
    """First line and number of lines of each chunk, of each cut."""
    h = [xxhash.xxh64(x.encode(), seed=42).intdigest() for x in lines]
    h = [(x - (x >> 63 << 64)) % chunks.PRIME for x in h]
    rolled = [(x + chunks.BASE * (h[k - 1] if k else 0)) % chunks.PRIME for k, x in enumerate(h)]
    spans = set()
    for cut in range(chunks.CUTS):
        hashed = [xxhash.xxh64(struct.pack("<i", cut), seed=xxhash.xxh64(struct.pack("<q", r), seed=42).intdigest()).intdigest() for r in rolled]
        start = 0
        for k in range(len(lines)):
            if k == len(lines) - 1 or (start < k < len(lines) - 2 and hashed[k] % chunks.DIVISOR == 0):
                spans.add((start, k - start + 1))
                start = k + 1
    return spans


def lost_lines(texts: dict[int, str | None]) -> dict[int, set[int]]:
    """Numbers of the lines that go from each text: those of chunks that stand earlier as well."""
    seen: set[tuple[str, ...]] = set()
    out = {}
    for i in sorted(texts):
        lines = (texts[i] or "").split("\n")
        out[i] = set()
        for at, n in sorted(line_spans(lines)) if len(lines) > 1 else ():
            assert n >= chunks.LEAST_LINES
            chunk = tuple(lines[at : at + n])
            if chunk in seen:
                out[i] |= set(range(at, at + n))
            seen.add(chunk)
    return out


def test_line_runs(spark):
    """Chunks inside a run that an earlier document has go, whatever stands around it, and nothing else does; copies go whole."""
    rnd = random.Random(12)
    lines = [" ".join(rnd.choice(VOCAB) for _ in range(6)) for _ in range(900)]
    first = [lines[20 * k : 20 * k + 20] for k in range(20)]
    again = [[lines[500 + 2 * k], *first[k][3 : 5 + k % 10], lines[501 + 2 * k]] for k in range(20)]
    rows = [(k, "\n".join(t)) for k, t in enumerate(first + again)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    out = {r["doc_id"]: r["text"].split("\n") for r in chunks.without_repeats(df).collect()}
    gone = lost_lines(dict(rows))
    assert all(out[k] == first[k] for k in range(20))
    assert all(out[20 + k] == [x for n, x in enumerate(again[k]) if n not in gone[20 + k]] for k in range(20))
    assert sum(map(len, gone.values())) and all({0, len(again[k]) - 1}.isdisjoint(gone[20 + k]) for k in range(20))
    assert chunks.without_repeats(spark.createDataFrame([(1, "\n".join(lines[:50])), (2, "\n".join(lines[:50]))], df.schema)).where("doc_id = 2").first()["text"] == ""


def test_near_duplicates(spark, docs, empty):
    out = {(r["id"], bytes(r["digest"])): r for r in dart.near_duplicates(docs).collect()}
    rows = sorted({(r["doc_id"], r["text"] or "") for r in docs.where("doc_id is not null").collect()})
    bags = {i: shingles(t) for i, t in rows}
    text = dict(rows)
    root = {i: i for i, _ in rows}

    def find(x: int) -> int:
        while root[x] != x:
            x = root[x]
        return x

    for a in bags:
        for b in bags:
            if a < b:
                whole = sum((bags[a] | bags[b]).values())
                if text[a] == text[b] or whole and sum((bags[a] & bags[b]).values()) / whole >= dart.LEAST:
                    x, y = find(a), find(b)
                    root[max(x, y)] = min(x, y)
    for (i, _), r in out.items():
        if i is not None:
            assert r["class_id"] == find(i)
    assert find(8) == find(7) and find(5) == 3
    assert dart.near_duplicates(empty).count() == 0


def test_dense_cluster_is_settled(spark):
    """Many texts around one base, with likeness on both sides of the threshold: the classes are those of all pairs."""
    rnd = random.Random(8)
    base = [rnd.choice(VOCAB) for _ in range(120)]
    rows = []
    for k in range(90):
        w = list(base)
        for _ in range(rnd.randint(0, 6)):
            w[rnd.randrange(len(w))] = rnd.choice(VOCAB)
        rows.append((k, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["id"]: r["class_id"] for r in dart.near_duplicates(df).collect()}
    bags = {k: shingles(t) for k, t in rows}
    links = spark.createDataFrame([(a, b) for a in bags for b in bags if a < b and sum((bags[a] & bags[b]).values()) / sum((bags[a] | bags[b]).values()) >= dart.LEAST], "a bigint, b bigint")
    want = {r["node"]: r["component"] for r in connected_components(links).collect()}
    assert got == {k: want.get(k, k) for k in bags}


def test_block_pairs_are_dealt_one_by_one(spark, monkeypatch):
    """The exchange before the comparison goes by cluster and both blocks, and small blocks give the links of one large block."""
    rnd = random.Random(31)
    base = [prose(60, rnd).split() for _ in range(3)]
    rows = []
    for k in range(90):
        w = list(base[k % 3])
        w[rnd.randrange(len(w))] = f"edit{k}"
        rows.append((k, " ".join(w)))
    df = spark.createDataFrame(rows, "id bigint, text string")
    links = spark.createDataFrame([], "a bigint, b bigint")
    buckets = spark.createDataFrame([(1, k) for k in range(90)], "band bigint, id bigint")
    found = []
    for texts in (2048, 20):
        monkeypatch.setattr(dart, "BLOCK_TEXTS", texts)
        monkeypatch.setattr(dart, "TILE", 7)
        plans = []
        monkeypatch.setattr(dart, "materialize", lambda d, label, real=dart.materialize, plans=plans: plans.append(d) or real(d, label))
        edges = dart._settled(links, buckets, df)
        plan = plans[-1]._jdf.queryExecution().executedPlan().toString()
        assert re.search(r"hashpartitioning\(cluster#\w+, i#\w+, j#\w+", plan)
        parts = {r["node"]: r["component"] for r in connected_components(edges).collect()}
        found.append(parts)
        monkeypatch.undo()
    bags = {k: shingles(t) for k, t in rows}
    near = {k: [j for j in bags if j != k and 5 * sum((bags[k] & bags[j]).values()) >= 4 * sum((bags[k] | bags[j]).values())] for k in bags}
    label = {k: k for k in bags}
    for _ in bags:
        label = {k: min([label[k], *(label[j] for j in near[k])]) for k in bags}
    assert found[0] == found[1] == {k: v for k, v in label.items() if near[k]}


def test_dart_agreement_is_weighted_likeness():
    rnd = np.random.default_rng(1)
    items = rnd.integers(1, 1 << 60, 300).astype(np.uint64)
    wa, wb = rnd.random(300) * 3, rnd.random(300) * 3
    doc = np.repeat([0, 1], 300)
    errors = []
    for salt in range(8):
        s, ok = dart.dart_signatures(doc, np.concatenate([items, items]) ^ np.uint64(salt), np.concatenate([wa, wb]), 2)
        assert ok.all()
        errors.append((s[0] == s[1]).mean() - np.minimum(wa, wb).sum() / np.maximum(wa, wb).sum())
    assert abs(np.mean(errors)) < 0.04


def test_components(spark, empty):
    rnd = random.Random(5)
    edges = [(i, i + 1) for i in range(1000, 1200)] + [(rnd.randrange(300), rnd.randrange(300)) for _ in range(150)] + [(5000, 5000 + k) for k in range(1, 100)]
    root: dict[int, int] = {}

    def find(x: int) -> int:
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = {r["node"]: r["component"] for r in connected_components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {n: find(n) for a, b in edges if a != b for n in (a, b)}
    assert connected_components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_sieve(spark):
    rows, wanted = spark.range(5000).withColumnRenamed("id", "k"), spark.range(0, 5000, 7).withColumnRenamed("id", "w")
    maybe, no = sieve(rows, F.col("k"), wanted, F.col("w"))
    assert maybe.count() + no.count() == 5000
    assert no.join(wanted, F.col("k") == F.col("w")).count() == 0
    assert maybe.count() < 1000


def test_vectors(spark):
    rnd = np.random.default_rng(4)
    v = rnd.normal(size=(400, 16))
    v[50:120] = v[50] + 0.03 * rnd.normal(size=(70, 16))
    v[130] = 5 * v[131]
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(900, None), (901, []), (902, [0.0] * 16), (903, [float("nan")] * 16), (904, [1.0, 2.0]), (905, [2.0, 4.0]), (5, v[5].tolist()), (906, [None] * 16)]
    out = {r["id"]: r for r in vectors.near_vectors(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")).collect()}
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    assert [out[i]["n_links"] for i in range(400)] == near.sum(1).tolist()
    label = np.arange(400)
    while True:
        new = np.minimum(label, np.where(near, label[None, :], 10**9).min(1))
        if (new == label).all():
            break
        label = new
    assert [out[i]["component_id"] for i in range(400)] == label.tolist()
    assert all(out[i]["n_links"] == 0 and out[i]["component_id"] == i for i in (900, 901, 902, 903, 906))
    assert out[905]["component_id"] == 904 and out[905]["n_links"] == 1
    assert len(out) == 408 - 1
    assert vectors.near_vectors(spark.createDataFrame([], "vec_id bigint, embedding array<double>")).count() == 0


def test_audits_without_links_decide_nothing():
    """Shards that share no link keep the first beam; a few isolated pairs beside a large group are all found."""
    rnd = np.random.default_rng(12)
    a, b = (vectors._unit(rnd.normal(size=(700, 24))) for _ in range(2))
    shards = [(vectors.Graph(x.astype(np.float32)), x) for x in (a, b)]
    links, recall, beam = vectors.search_pair(*shards, False)
    assert not links.any() and recall is None and beam == vectors.BEAM
    b[:300] = vectors._unit(b[400][None] + 0.01 * rnd.normal(size=(300, 24)))
    b[500:520] = vectors._unit(a[:20] + 0.01 * rnd.normal(size=(20, 24)))
    second = (vectors.Graph(b.astype(np.float32)), b)
    for x, y, same in ((shards[0], second, False), (second, second, True)):
        links, recall, _ = vectors.search_pair(x, y, same)
        true = x[1] @ y[1].T >= vectors.LEAST
        if same:
            np.fill_diagonal(true, False)
        assert (links & true).sum() / true.sum() >= 0.9 and not (links & ~true).any()


def test_vector_shards_are_not_sent_once_per_shard(spark, monkeypatch):
    """More shards don't make more bytes of exchange: a pair of shards reads two files, and links stay those of all pairs."""
    monkeypatch.setattr(vectors, "SHARD_MOST", 64)
    rnd = np.random.default_rng(14)
    v = rnd.normal(size=(1600, 16)).astype(np.float32)
    v[100:140] = v[100] + 0.03 * rnd.normal(size=(40, 16)).astype(np.float32)
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id bigint, embedding array<float>").cache()
    store = spark.sparkContext._jsc.sc().statusStore()

    def written() -> int:
        return sum(x.shuffleWriteBytes() for x in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)))

    df.count()
    before = written()
    out = {r["id"]: r["n_links"] for r in vectors.near_vectors(df).collect()}
    assert written() - before < 4 * v.nbytes
    u = v.astype(np.float64) / np.linalg.norm(v.astype(np.float64), axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    assert [out[i] for i in range(1600)] == near.sum(1).tolist()


def test_graph_recall():
    rnd = np.random.default_rng(2)
    v = rnd.normal(size=(1500, 24)).astype(np.float32)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    g = vectors.Graph(v)
    ids, _ = g.search(v[:200], 64)
    true = np.argsort(-(v[:200] @ v.T), axis=1)[:, :10]
    assert np.mean([len(set(a[:10]) & set(b)) / 10 for a, b in zip(ids, true, strict=True)]) >= 0.9


def test_warc_round_trip(spark, tmp_path):
    rows = [(3, "http://a/3", "<p>é</p>"), (1, "http://a/1 b", "<p>é</p>"), (2, None, None), (7, "u", ""), (9, "u", "x" * 100_000), (8, "v", "x" * 100_000), (None, "n", "alone"), (4, "t", "a\r\n\r\nb")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    manifest = warc.write_archives(pages, str(tmp_path / "w"), roll=500).collect()
    assert sum(r["records"] for r in manifest) == len(rows) and len(manifest) > 1
    back = {r["page_id"]: r for r in warc.read_archives(spark, str(tmp_path / "w")).collect()}
    first: dict[str, int | None] = {}
    for i, _, h in sorted(rows, key=lambda r: (r[0] is None, r[0])):
        first.setdefault(h or "", i)
    for i, _, h in rows:
        data, r = (h or "").encode(), back[i]
        assert r["payload_bytes"] == len(data)
        assert r["payload_digest"] == base64.b32encode(hashlib.sha1(data).digest()).decode()
        own = first[h or ""] == i
        assert (r["record_type"], r["refers_to"]) == (("response", None) if own else ("revisit", first[h or ""]))
        assert not own or bytes(r["payload"]) == data
    assert not list((tmp_path / "w").glob("_temporary/*"))
    warc.write_archives(pages.repartition(5), str(tmp_path / "again"), roll=500)
    files = sorted(p.name for p in (tmp_path / "w").glob("part-*"))
    assert files == sorted(p.name for p in (tmp_path / "again").glob("part-*"))
    assert all((tmp_path / "w" / f).read_bytes() == (tmp_path / "again" / f).read_bytes() for f in files)
    only = warc.write_archives(pages, str(tmp_path / "big"), least_bytes=1000)
    assert only.count() >= 1
    kinds = Counter(r["record_type"] for r in warc.read_archives(spark, str(tmp_path / "big")).collect())
    assert kinds == {"response": 7, "revisit": 1}
    assert warc.write_archives(pages.where("false"), str(tmp_path / "none")).count() == 0
    warc.write_archives(pages.where("page_id = 3"), str(tmp_path / "w"))  # the folder still holds files of the first write
    assert [r["page_id"] for r in warc.read_archives(spark, str(tmp_path / "w")).collect()] == [3]
    assert warc.read_archives(spark, str(tmp_path / "none")).count() == 0


def test_warc_shards_grow():
    assert [warc._shards(n) for n in (0, 1, warc.SHARD_BYTES + 1)] == [1, 1, 2]
    assert warc._shards(10**14) > 100_000 and 10**14 / warc._shards(10**14) < 1 << 30


def test_warc_many_shards(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(warc, "SHARD_BYTES", 100)
    pages = spark.createDataFrame([(k % 40, f"u{k}", "p" * (k % 17)) for k in range(200)], "page_id bigint, url string, html string")
    manifest = warc.write_archives(pages, str(tmp_path / "m")).collect()
    assert len({r["shard"] for r in manifest}) > 5 and sum(r["records"] for r in manifest) == 200
    assert warc.read_archives(spark, str(tmp_path / "m")).count() == 200


def codec() -> tuple[bpe.Codec, tiktoken.Encoding]:
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    c = bpe.Codec(bpe.read_ranks(path), _tokenizer_assets.PATTERN)
    return c, tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=c.ranks, special_tokens={})


def test_bpe_equals_the_library(spark, docs):
    c, enc = codec()
    rnd = random.Random(1)
    texts = ["".join(rnd.choice("abcdeéßthein aA1 ''\n  好🙂") for _ in range(rnd.randint(0, 60))) for _ in range(2000)]
    texts += ["", "a" * 50_000, "ab" * 200, "<|endoftext|>", "\x00\x7f", *(r["text"] or "" for r in docs.collect())]
    got = list(c.encode_all(texts))
    assert got == [enc.encode_ordinary(t) for t in texts]
    assert [c.decode(i).decode() for i in got] == texts


def test_bpe_lower_rank_comes_first():
    """A merge may bring up a pair of lower rank than its own; that pair goes first."""
    ranks = {bytes([b]): b for b in range(256)} | {b"abc": 256, b"bc": 257, b"ab": 258, b"cab": 259, b"abcab": 260}
    data = b"\n".join(base64.b64encode(t) + b" " + str(r).encode() for t, r in ranks.items())
    c = bpe.Codec(data, r"[a-z]+")
    enc = tiktoken.Encoding("own", pat_str=r"[a-z]+", mergeable_ranks=ranks, special_tokens={})
    rnd = random.Random(3)
    for t in ["".join(rnd.choice("abc") for _ in range(rnd.randint(1, 12))) for _ in range(500)]:
        assert c.encode(t) == enc.encode_ordinary(t), t


def test_bpe_tables(spark, docs, empty):
    path, pattern = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN
    out = bpe.decode(bpe.encode(docs.withColumn("ids", F.lit(1)), path, pattern), path, pattern).collect()
    assert all((r["text"] or "") == r["decoded"] for r in out)
    assert bpe.token_digests(empty, path, pattern).count() == 0


def test_language(spark, empty):
    rnd = random.Random(6)
    syllables = {"aa": ["ka", "ro", "mi", "tu"], "bb": ["sch", "en", "ung", "ei"], "cc": ["eau", "que", "ois", "tre"]}
    rows = [(k, " ".join("".join(rnd.choice(syllables[lang]) for _ in range(3)) for _ in range(30)), lang) for k in range(150) for lang in [list(syllables)[k % 3]]]
    odd = [(900, None, None), (901, "", "aa"), (902, "12 34 !!", None), (903, "ka" * 30_000, None), (904, "k", None)]
    df = spark.createDataFrame([*rows, *odd], "doc_id bigint, text string, lang string")
    model = language.fit(df.where("doc_id < 60"))
    out = {r["doc_id"]: r for r in language.predict(df.withColumn("score", F.lit(1)), model, ["doc_id", "lang"]).collect()}
    held = [r for r in rows if r[0] >= 60]
    assert sum(out[i]["lang_pred"] == lang for i, _, lang in held) / len(held) >= 0.98
    assert [out[i]["lang_pred"] for i in (900, 901, 902)] == ["und"] * 3
    assert out[903]["lang_pred"] == "aa" and out[904]["lang_pred"] in syllables
    assert all(0 <= r["score"] <= 1 for r in out.values())
    assert language.predict(empty, language.fit(empty), ["doc_id"]).count() == 0
    clash = language.predict(df.withColumn("lang_pred", F.lit("x")).withColumn("id", F.lit(1)), model, ["lang_pred", "id", "text", "doc_id"])
    assert clash.columns == ["id", "text", "doc_id", *language.MADE] and {r["doc_id"]: r["text"] for r in clash.collect()} == {r["doc_id"]: r["text"] for r in df.collect()}
    nothing = language.predict(df, language.fit(empty), ["doc_id"]).collect()
    assert {r["lang_pred"] for r in nothing} == {"und"}


def test_cross_parsing_counts():
    """The table-driven parse cuts a text into the phrases that a naive greedy parse finds."""
    rnd = random.Random(7)
    sample = "".join(rnd.choice("abcd ") for _ in range(300))
    model = language.Model({"x": [sample]})
    text = "".join(rnd.choice("abcde ") for _ in range(5 * language.SEGMENT)) + sample[5:] + sample
    n, at = 0, 0
    while at < len(text):
        size = 1
        while at + size < len(text) and text[at : at + size + 1] in sample:
            size += 1
        at += size
        n += 1
    codes = np.frombuffer(text.encode("utf-32-le"), np.uint32)
    assert language.phrases(codes, np.array([0, len(text)]), model.dense())[0, 0] == n


def test_large_alphabets_stay_apart():
    """Characters are told apart however many there are: the parse of several hundred kinds is the naive one, and texts of other kinds match nothing."""
    rnd = random.Random(8)
    han, hangul = [chr(0x4E00 + k) for k in range(400)], [chr(0xAC00 + k) for k in range(400)]
    words = {"ko": ["".join(rnd.choice(hangul) for _ in range(2)) for _ in range(300)], "zh": ["".join(rnd.choice(han) for _ in range(2)) for _ in range(300)]}
    made = {k: "".join(rnd.choice(w) for _ in range(1500)) for k, w in words.items()}
    model = language.Model({k: [t] for k, t in made.items()} | {"en": [prose(200, rnd)]})
    texts = ["".join(rnd.choice(words[k]) for _ in range(language.SEGMENT)) + made[k][:700] for k in ("ko", "zh")]
    codes = np.frombuffer("".join(texts).encode("utf-32-le"), np.uint32)
    got = language.phrases(codes, np.array([0, len(texts[0]), len(codes)]), model.dense())
    for row, text in zip(got, texts, strict=True):
        for lang, n in zip(model.languages, row, strict=True):
            at = want = 0
            while at < len(text):
                size = 1
                while at + size < len(text) and text[at : at + size + 1] in made.get(lang, ""):
                    size += 1
                at, want = at + size, want + 1
            assert n == want
    assert got[0].argmin() == model.languages.index("ko") and got[1].argmin() == model.languages.index("zh")


def test_junk_and_unlearned_languages_go(spark):
    import corpus_pipeline

    rnd = random.Random(14)
    letters = "abcdefghijklmnopqrstuvwxyz"
    rows = [(k, prose(90, rnd), "en", "a", 1) for k in range(300)] + [(400, prose(4, rnd), "en", "a", 1)]
    rows += [(1000 + k, "".join(rnd.choice(letters) for _ in range(400)), "en" if k == 0 else None, "a", 1) for k in range(10)]
    rows += [(2000 + k, " ".join("".join(rnd.choice("bcdfghjklmnpqrstvwxz") for _ in range(6)) for _ in range(60)), None, "a", 1) for k in range(10)]
    rows += [(3000 + k, " ".join("".join(rnd.choice(["що", "ні", "ро", "за"]) for _ in range(3)) for _ in range(40)), None, "a", 1) for k in range(10)]
    left = {r["doc_id"] for r in corpus_pipeline.identify_language(spark, spark.createDataFrame(rows, SCHEMA), "").collect()}
    assert left == {*range(300), 400}
