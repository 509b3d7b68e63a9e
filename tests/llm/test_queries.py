"""Every registered query on a small folder of tables, held against brute force or its SQL."""

from __future__ import annotations

import base64
import hashlib
import random
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
from graphsel import _tokenizer_assets
import pytest
import tiktoken

from graphsel.llm import queries
from graphsel.llm.bpe import Codec, read_ranks
from tests.llm.test_operators import lost_lines, prose, shingles

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def texts() -> list[str | None]:
    rnd = random.Random(77)
    shared = prose(60, rnd)
    out: list[str | None] = [prose(rnd.randint(20, 160), rnd) for _ in range(70)]
    out[1] = out[2]
    out[3] = out[4] + " one more word"
    out[5], out[6], out[7], out[8] = None, "", " \n ", "12 34"
    out[9], out[10] = out[9] + ".\n" + shared, out[10] + ".\n" + shared + "\nlast line"
    out[11] = "password = 'hunter2hunter2' AKIAABCDEFGHIJKLMN " + "0123456789abcdef" * 2 + " é " + out[11]
    out[12] = "token: abcdefghijklmnop, deadbeefdeadbeefdeadbeef\nSecret:short api-key=x"
    out[13] = "a\nb\nc\na\nb\nz\na\nb"
    out[14] = prose(3000, rnd)
    return out


@pytest.fixture(scope="module")
def sf(spark, tmp_path_factory):
    folder = tmp_path_factory.mktemp("sf")
    rnd, rows = random.Random(5), []
    for k, t in enumerate(texts()):
        lang = ["aa", "bb"][k % 2]
        if t and k % 2 and k > 14:
            t = t.translate(str.maketrans("abcdefghijklm", "nzyxwvutsrqpo"))
        rows.append((k * 3, t, None if k % 17 == 0 else lang, ["s1", "s2", None][k % 3], len(t or "")))
    spark.createDataFrame(rows, DOCS).coalesce(1).write.parquet(f"{folder}/documents.parquet")
    pages = [(k, f"http://x/{k}", rnd.choice(["", "<p>é</p>", "<p>b</p>", None, "x" * rnd.randint(1, 900)])) for k in range(80)]
    spark.createDataFrame(pages, "page_id bigint, url string, html string").write.parquet(f"{folder}/pages.parquet")
    rng = np.random.default_rng(9)
    v = rng.normal(size=(300, 20))
    v[20:60] = v[20] + 0.03 * rng.normal(size=(40, 20))
    vectors = [(k, x.tolist(), "l") for k, x in enumerate(v)] + [(400, None, "l"), (401, [0.0] * 20, "m")]
    spark.createDataFrame(vectors, "vec_id bigint, embedding array<double>, label string").write.parquet(f"{folder}/embeddings.parquet")
    return str(folder)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}


def run(spark, sf, name) -> list:
    return queries.QUERIES[name](spark, sf).collect()


def sha(text: str | bytes) -> str:
    return hashlib.sha256(text if isinstance(text, bytes) else text.encode()).hexdigest()


def test_op1(spark, sf, docs):
    order = sorted(docs, reverse=True)
    out = {r["doc_id"]: r for r in run(spark, sf, "op1_fingerprints")}
    assert set(out) == set(docs)
    for k, i in enumerate(order):
        text, other = docs[i]["text"] or "", docs[order[(k + 1) % len(order)]]["text"] or ""
        third = len(text) // 3
        edited = text[: len(text) - third] + other[:third]
        r = out[i]
        assert r["n_chars"] == len(text) and r["edited_sha256"] == sha(edited)
        for b, near in ((edited, r["near_edited"]), (other, r["near_next"])):
            x, y = set(shingles(text)), set(shingles(b))
            assert abs((len(x & y) / len(x | y) if x | y else 1.0) - near) < 0.2 and 0 <= near <= 1
    assert out[3]["fingerprint"] == out[6]["fingerprint"] != out[0]["fingerprint"]


def test_op2(spark, sf):
    rows = spark.read.parquet(f"{sf}/embeddings.parquet").collect()
    v = {r["vec_id"]: np.array(r["embedding"]) for r in rows if r["embedding"] and any(r["embedding"])}
    ids = sorted(v)
    u = np.array([v[i] / np.linalg.norm(v[i]) for i in ids])
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    label = np.arange(len(ids))
    for _ in ids:
        label = np.minimum(label, np.where(near, label[None, :], len(ids)).min(1))
    want = {i: (int(near[k].sum()), ids[label[k]], ids[label[k]] == i) for k, i in enumerate(ids)} | {i: (0, i, True) for i in (400, 401)}
    assert {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in run(spark, sf, "op2_vectors")} == want


def test_op3(spark, sf, docs):
    assign = re.compile(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
    out = {r["doc_id"]: r for r in run(spark, sf, "op3_secrets")}
    assert set(out) == set(docs)
    total = Counter()
    for i, d in docs.items():
        t = d["text"] or ""
        found = {"assign": [m for m in assign.finditer(t) if len(m[1]) >= 12], "access": [m for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 18], "hex": [m for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 16]}
        spans = sorted((m.start(), k, kind, m.end()) for k, (kind, ms) in enumerate(found.items()) for m in ms)
        named = [f"{kind}:{a}:{b}" for a, _, kind, b in spans]
        assert (out[i]["n_assign"], out[i]["n_access"], out[i]["n_hex"]) == tuple(len(ms) for ms in found.values())
        assert out[i]["base_sha256"] == sha(",".join(named)) and [s for s in out[i]["spans"].split(",") if s and not s.startswith("markov")] == named
        total.update({k: len(m) for k, m in found.items()})
    assert min(total.values()) > 0


@pytest.mark.parametrize("name", ["op4_mixing", "op5_substrings"])
def test_op4_and_op5(spark, sf, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet/*.parquet'")
    want = con.execute(queries.ORACLES[name]).fetch_df()
    got = queries.QUERIES[name](spark, sf).toPandas()[list(want.columns)]
    key = [c for c in ("doc_id", "place") if c in want.columns]
    a, b = (x.sort_values(key).round(6).reset_index(drop=True) for x in (got, want))
    assert len(a) and a.equals(b.astype(a.dtypes.to_dict()))


def test_op6(spark, sf):
    rows = spark.read.parquet(f"{sf}/pages.parquet").collect()
    first: dict[str, int] = {}
    for r in sorted(rows, key=lambda r: r["page_id"]):
        first.setdefault(r["html"] or "", r["page_id"])
    want = {}
    for r in rows:
        data, own = (r["html"] or "").encode(), first[r["html"] or ""]
        want[r["page_id"]] = (len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "response" if own == r["page_id"] else "revisit", None if own == r["page_id"] else own)
    assert {r["page_id"]: (r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in run(spark, sf, "op6_warc")} == want


def test_op7(spark, sf, docs):
    bags = {i: shingles(d["text"]) for i, d in docs.items()}
    near = {i: [j for j in docs if (docs[i]["text"] or "") == (docs[j]["text"] or "") or bags[i] and 5 * sum((bags[i] & bags[j]).values()) >= 4 * sum((bags[i] | bags[j]).values())] for i in docs}
    label = {i: i for i in docs}
    for _ in range(6):
        label = {i: min(label[j] for j in near[i]) for i in docs}
    assert {r["doc_id"]: r["class_id"] for r in run(spark, sf, "op7_near_duplicates")} == label


def test_op8(spark, sf, docs):
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=Codec(read_ranks(path), _tokenizer_assets.PATTERN).ranks, special_tokens={})
    for r in run(spark, sf, "op8_bpe"):
        text = docs[r["doc_id"]]["text"] or ""
        ids = enc.encode_ordinary(text)
        assert (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) == (len(ids), sha(",".join(map(str, ids))), sha(text))


def test_op9(spark, sf, docs):
    """The expected lines: of each chunk of each cut, all occurrences but the earliest go."""
    out = {r["doc_id"]: r for r in run(spark, sf, "op9_lines")}
    assert set(out) == set(docs)
    gone = lost_lines({i: docs[i]["text"] for i in docs})
    for i in docs:
        text = docs[i]["text"]
        assert out[i]["n_removed"] == len(gone[i])
        assert out[i]["text"] == (None if text is None else "\n".join(x for k, x in enumerate(text.split("\n")) if k not in gone[i]))


def test_op10(spark, sf, docs, tmp_path):
    held = {i: zlib.crc32(str(i).encode()) % 4 == 2 for i in docs}
    out = {r["doc_id"]: r for r in run(spark, sf, "op10_language")}
    assert {i: r["held_out"] for i, r in out.items()} == held
    assert all(0 <= r["score"] <= 1 for r in out.values())
    assert all((out[i]["lang_pred"] == "und") == (not any(map(str.isalpha, d["text"] or ""))) for i, d in docs.items())
    asked = [i for i in docs if i > 42 and docs[i]["lang"]]
    assert sum(out[i]["lang_pred"] == docs[i]["lang"] for i in asked) >= 0.95 * len(asked)
    changed = [(i, d["text"], "zz" if held[i] else d["lang"], "other", 0) for i, d in docs.items()]
    spark.createDataFrame(changed, DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    again = {r["doc_id"]: r["lang_pred"] for r in run(spark, str(tmp_path), "op10_language")}
    assert again == {i: r["lang_pred"] for i, r in out.items()}


def test_pipeline(spark, sf, docs):
    out = run(spark, sf, "pipeline")
    assert out and {r["doc_id"] for r in out} <= set(docs) and all(r["n_tokens"] == len(r["token_ids"]) > 0 for r in out)
