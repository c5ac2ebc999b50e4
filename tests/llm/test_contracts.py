"""The queries' contracts on a small folder of tables, names that clash with the operators' own, extreme ids, and near-equal vectors."""

import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from cellweave.llm import fingerprints, language_id, line_dedup, metric_search, ngram_join, passage_dedup, pii, registry, source_mix, token_counts
from cellweave.llm.common import repeats, scratch_path

RNG = random.Random(9)
WORDS = ["".join(RNG.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(RNG.randint(3, 8))) for _ in range(400)]
OWN = ["_key", "_copy", "_id", "_uid", "_passes", "removed", "_removed", "_cut", "spans", "_count", "_digest", "_d", "_h", "_t", "_KEY2"]


def prose(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("tables")
    huge = "\n".join(f"{k} {prose(40, 900 + k)}" for k in range(4000))  # over 1 MB, all its lines different
    texts = [prose(90, k) for k in range(8)] + [None, "", " \n\t", huge, prose(90, 1), "a@b.cd and 10.1.2.3 \U0001f600", prose(89, 2) + " edited"]
    rows = [(k, t, ("en", "de", None)[k % 3], ("a", "b", None)[k % 3]) for k, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").withColumn("extra", F.lit(1)).write.parquet(f"{path}/documents.parquet")
    rng = np.random.default_rng(4)
    vectors = [(k, [float(x) for x in rng.normal(size=5)]) for k in range(300)] + [(300, None)]
    spark.createDataFrame(vectors, "vec_id long, embedding array<float>").write.parquet(f"{path}/embeddings.parquet")
    return str(path), texts, vectors


def test_queries_keep_their_contracts(spark, folder):
    path, texts, vectors = folder
    q = registry.queries()
    got = {name: q[name](spark, path) for name in q if name not in ("pipeline", "op4_line_dedup", "op5_passage_dedup", "op10_ngram_join")}
    first = {
        "op1_language_id": ["doc_id:bigint", "held_out:boolean", "lang_pred:string", "score:double"],
        "op2_token_counts": ["doc_id:bigint", "n_bytes:bigint", "n_tokens:bigint", "over_limit:boolean"],
        "op3_source_mix": ["doc_id:bigint", "size:bigint", "source_size:bigint", "target:double", "taken:bigint"],
        "op6_fingerprints": ["doc_id:bigint", "n_chars:bigint", "edited_sha256:string", "fingerprint:string", "edited_fingerprint:string", "near_edited:double", "near_next:double"],
        "op8_metric_search": ["query_id:bigint", "rank:int", "vec_id:bigint", "score:bigint"],
        "op9_pii": ["doc_id:bigint", "n_email:bigint", "n_ip:bigint", "n_card:bigint", "n_phone:bigint", "base_sha256:string", "spans:string"],
    }
    for name, columns in first.items():
        assert [f"{c}:{t}" for c, t in got[name].dtypes][: len(columns)] == columns, name
    rows = {name: {r[0]: r for r in df.collect()} for name, df in got.items() if name != "op8_metric_search"}
    assert all(set(r) == set(range(len(texts))) for r in rows.values())
    clean = [t or "" for t in texts]
    for i, t in enumerate(clean):
        assert rows["op2_token_counts"][i]["n_bytes"] == len(t.encode())
        assert rows["op2_token_counts"][i]["over_limit"] == (rows["op2_token_counts"][i]["n_tokens"] > 1024)
        assert rows["op3_source_mix"][i]["size"] == len(re.findall(r"[^\x20\x09-\x0D]+", t))
        one = rows["op1_language_id"][i]
        assert (one["lang_pred"] == "und") == (not re.search(r"[^\W\d_]", t)) and 0 <= one["score"] <= 1
        after, n = clean[(i + 1) % len(clean)], len(t) // 4
        edited = t[: len(t) - n] + after[:n]
        six = rows["op6_fingerprints"][i]
        assert six["n_chars"] == len(t) and six["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= six["near_edited"] <= 1 and 0 <= six["near_next"] <= 1
        nine = rows["op9_pii"][i]
        base = [f"email:{m.start()}:{m.end()}" for m in re.finditer(pii.EMAIL, t)] + [f"ip:{m.start()}:{m.end()}" for m in re.finditer(pii.IP, t) if all(int(p) <= 255 for p in m[0].split("."))]
        if i != 11:
            assert nine["base_sha256"] == hashlib.sha256(",".join(base).encode()).hexdigest() and nine["n_email"] + nine["n_ip"] == len(base)
            assert len([x for x in nine["scores"].split(",") if x]) == nine["n_spans"]
    assert rows["op6_fingerprints"][1]["fingerprint"] == rows["op6_fingerprints"][12]["fingerprint"]
    assert sum(rows["op3_source_mix"][i]["taken"] for i in range(len(texts))) > 0
    whole = [(k, [int(np.floor(1024 * float(np.float32(x)))) for x in v]) for k, v in vectors if v]
    found = {}
    for r in got["op8_metric_search"].collect():
        found.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert set(found) == {0, 100, 200}
    for k, best in found.items():
        want = sorted((-sum(a * b for a, b in zip(whole[k][1], v)), i) for i, v in whole if i != k)[:10]
        assert sorted(best) == [(j + 1, i, -s) for j, (s, i) in enumerate(want)]


def test_columns_that_clash_stay(spark):
    """Columns named as the operators' own keep their values."""
    text = prose(60, 70)
    rows = [(k, f"{text}\nline {k} {prose(9, k)}", "a", "en") for k in range(4)] + [(9, prose(50, 71), "b", "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string").withColumns({c: F.concat(F.lit(c), F.col("doc_id")) for c in OWN})
    decided = passage_dedup.dedup_passages(docs)
    outs = [line_dedup.dedup_lines(docs), ngram_join.keep_one_of_each(docs), source_mix.mix_sources(docs), passage_dedup.cut_spans(docs, decided)]
    for out in outs:
        assert out.columns == docs.columns
        kept = out.collect()
        assert kept and all(r[c] == f"{c}{r['doc_id']}" for r in kept for c in OWN)
    from cellweave import _tokenizer_assets

    counted = token_counts.count_tokens(docs, _tokenizer_assets.path("byte_bpe_50k.json"), scratch_path(spark, "cache"))
    assert counted.columns == [*docs.columns, "n_bytes", "n_tokens"]
    assert all(r[c] == f"{c}{r['doc_id']}" for r in counted.collect() for c in OWN)


def test_a_null_id_comes_first(spark):
    found = spark.createDataFrame([(1, None, 8, 3), (1, 5, 7, 0), (1, None, 8, 2), (2, 5, 7, 4)], "class long, doc_id long, text_hash long, start int")
    got = repeats(found, ["class"]).collect()
    assert len(got) == 3 and {(r["first_doc"], r["first_hash"], r["first_start"]) for r in got} == {(None, 8, 2)}


def test_next_document_of_extreme_ids(spark):
    ids = [-(2**63), -5, 0, 1, 2, 3, 4, 2**40, 2**63 - 1]
    docs = spark.createDataFrame([(i, f"text of {i}") for i in ids], "doc_id long, text string")
    for bucket in (1, 2, 100):
        got = {r["doc_id"]: r["next_text"] for r in fingerprints.with_next(docs, F.length("text"), bucket).collect()}
        assert got == {i: f"text of {ids[(k + 1) % len(ids)]}" for k, i in enumerate(ids)}


def test_near_equal_and_large_vectors(spark):
    """Vectors that differ in one unit beside large norms, and products beyond what float64 holds, are ranked as whole numbers are."""
    rng = np.random.default_rng(6)
    base = rng.integers(-(10**6), 10**6, 12)
    near = [base + (rng.integers(-1, 2, 12) if k else 0) for k in range(200)]
    large = [rng.integers(-(2**28), 2**28, 4) for _ in range(60)]
    rows = [(k, [float(x) / 1024 for x in v]) for k, v in enumerate([*near, *large])]
    vectors = metric_search.quantized(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    index = metric_search.build_index(vectors, shard_rows=90)
    got = {}
    for r in metric_search.search_index(vectors.where("vec_id in (0, 77, 200, 231)"), index, k=7).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"]))
    whole = [[int(np.floor(1024 * x)) for x in v] for _, v in rows]
    for q in (0, 77, 200, 231):
        best = sorted((-sum(a * b for a, b in zip(whole[q], v)), i) for i, v in enumerate(whole) if i != q and len(v) == len(whole[q]))[:7]
        assert sorted(got[q]) == [(k + 1, i) for k, (_, i) in enumerate(best)]


def test_families_of_lines(spark):
    """Six families of 80 lines that share all but one or two words: what brute force removes goes."""
    r, lines = random.Random(31), []
    for f in range(6):
        own = prose(60, 4000 + f).split()
        for _ in range(80):
            w = list(own)
            for _ in range(r.choice((1, 2, 2))):
                w[r.randrange(60)] = r.choice(WORDS)
            lines.append(" ".join(w))
    lines = sorted(set(lines))
    sets = [{x[i : i + 10] for i in range(len(x) - 9)} for x in lines]
    up = list(range(len(lines)))
    for b in range(len(lines)):
        for a in range(b):
            if up[a] != up[b] and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = sorted((up[a], up[b]))
                up = [x if u == y else u for u in up]
    docs = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string")
    gone = {x["doc_id"]: x["removed"][0]["keeper_doc"] for x in line_dedup.removed_lines(docs).collect()}
    want = {i: u for i, u in enumerate(up) if u != i}
    assert len(set(gone) & set(want)) >= 0.99 * len(want) and set(gone) <= set(want)


def test_windows_of_a_long_text():
    """The windows of texts come in chunks of bounded size and hold every byte once."""
    rng = np.random.default_rng(3)
    sizes = [0, 5, 96, 97, 700_000, 1]
    offsets = np.append(0, np.cumsum(sizes))
    buffer = rng.integers(0, 256, int(offsets[-1])).astype(np.uint8)
    held = [b"" for _ in sizes]
    for rows, owner in language_id.windows(buffer, offsets):
        assert len(rows) <= 2048
        for row, i in zip(rows, owner.tolist()):
            held[i] += row[row != language_id.PAD].astype(np.uint8).tobytes()
    assert held == [buffer[a:b].tobytes() for a, b in zip(offsets[:-1], offsets[1:])]
