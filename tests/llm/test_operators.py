"""The text operators on small tables with nulls, empty and long texts, ties, repeated rows, extra columns, and no rows."""

import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from cellweave.llm import fingerprints, language_id, line_dedup, metric_search, ngram_join, passage_dedup, pii, piece_sampling, source_mix, token_counts
from cellweave.llm.common import components, scratch_path
from cellweave.llm.minhash import Bands, signature, masks

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
RNG = random.Random(5)
WORDS = ["".join(RNG.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(RNG.randint(3, 8))) for _ in range(400)]


def prose(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) for _ in range(n))


def table(spark, rows):
    return spark.createDataFrame([(i, t, lang, s, None if t is None else len(t)) for i, t, lang, s in rows], SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    """Every odd case at once; `key`, `size`, `root` and `span` clash with names inside the operators."""
    long_text = "\n".join(prose(60, k) for k in range(60))
    rows = [
        (1, prose(80, 1), "en", "a"),
        (2, prose(80, 1), "en", "a"),  # a copy
        (2, prose(80, 1), "en", "a"),  # a repeated row
        (3, None, "en", "b"),
        (4, "", None, None),
        (5, "   \n\t ", "de", "b"),
        (6, long_text, "fr", "c"),
        (None, prose(30, 2), "fr", "c"),
        (None, None, None, None),
        (7, "12 34 !!", "de", "a"),
        (8, "one", "de", "\U0001f600"),
        (9, prose(79, 1) + " changed", "en", "a"),
    ]
    return table(spark, rows).withColumns({"key": F.lit("x"), "size": F.lit(1), "root": F.lit(2), "span": F.lit(3), "n_tokens": F.lit(-1)})


@pytest.fixture(scope="module")
def none(spark):
    return table(spark, []).withColumns({"key": F.lit("x"), "size": F.lit(1), "root": F.lit(2), "span": F.lit(3), "n_tokens": F.lit(-1)})


def test_components(spark):
    edges = [(1, 2), (2, 3), (10, 11), (5, 5), (3, 1), (None, 4), (7, 8), (8, 9), (9, 30), (30, 2**40)] + [(100, 100 + k) for k in range(1, 50)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 10: 10, 11: 10, 7: 7, 8: 7, 9: 7, 30: 7, 2**40: 7} | {100 + k: 100 for k in range(50)}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_language_gradient():
    model = language_id.ByteGRU(["x", "y"], hidden=3, seed=1)
    rng = np.random.default_rng(0)
    x = rng.integers(97, 110, (7, 4)).astype(np.uint16)
    x[5:, 1] = language_id.PAD
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    _, grad = model.gradients(x, np.array([0, 1, 1, 0]))
    for k, place in (("U", (0, 1, 2)), ("V", (2, 1)), ("c", (0,)), ("E", (1, int(x[0, 0]), 4)), ("E", (0, int(x[2, 2]), 7))):
        keep, eps, losses = model.p[k][place], 1e-3, []
        for d in (eps, -eps):
            model.p[k][place] = keep + d
            losses.append(model.gradients(x, np.array([0, 1, 1, 0]))[0])
        model.p[k][place] = keep
        assert grad[k][place] == pytest.approx((losses[0] - losses[1]) / (2 * eps), abs=2e-4)


def test_language_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train(docs.where(~language_id.held_out()).select("text", "lang"))
    got = language_id.identify(docs, model, ["doc_id", "lang"]).where(language_id.held_out()).collect()
    assert len(got) > 150 and sum(r["lang"] == r["lang_pred"] for r in got) / len(got) > 0.97
    assert all(0 <= r["score"] <= 1 for r in got)


def test_language_odd(odd, none):
    model = language_id.train(odd.select("text", "lang"))
    got = language_id.identify(odd, model, ["doc_id"]).collect()
    assert len(got) == odd.count()
    und = [r["doc_id"] for r in got if r["lang_pred"] == "und"]
    assert sorted(und, key=str) == sorted([3, 4, 5, 7, None], key=str)
    assert language_id.train(none.select("text", "lang")) is None
    assert language_id.identify(none, None, ["doc_id"]).count() == 0
    assert {r["lang_pred"] for r in language_id.identify(odd, None, ["doc_id"]).collect()} == {"und"}


def test_token_counts(spark, odd, none):
    from cellweave import _tokenizer_assets
    from tokenizers import Tokenizer

    for name in ("byte_bpe_50k.json", "piece_bpe_32k.model"):
        path, cache = _tokenizer_assets.path(name), scratch_path(spark, "cache")
        special = table(spark, [(20, "a <|endoftext|> b</s>", "en", "a"), (21, "ﬁ 🎉 ▁x", "en", "a")])
        docs = odd.drop("n_tokens").unionByName(special, allowMissingColumns=True)
        first = token_counts.count_tokens(docs, path, cache)
        want = token_counts.counter(path)
        for r in first.collect():
            assert r["n_tokens"] == want([r["text"] or ""])[0] and r["n_bytes"] == len((r["text"] or "").encode())
        stored = spark.read.parquet(cache).count()
        assert stored == docs.select(F.coalesce("text", F.lit(""))).distinct().count()
        again = token_counts.count_tokens(docs.limit(5), path, cache)
        assert again.count() == 5 and spark.read.parquet(cache).count() == stored  # all hits: nothing is encoded
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert t.encode("<|endoftext|>", add_special_tokens=False).ids == [50256]
    assert token_counts.count_tokens(none, path, cache).count() == 0


def water(sizes):
    w = {s: (1, 2, 3)[k % 3] for k, s in enumerate(sorted(sizes, key=lambda s: (s is None, (s or "").encode())))}
    total, free, out = sum(sizes.values()), dict(w), {}
    while free:
        level = (total - sum(out.values())) / sum(free.values())
        over = [s for s in free if level * free[s] > 3 * sizes[s]]
        if not over:
            return out | {s: level * v for s, v in free.items()}
        for s in over:
            out[s] = 3 * sizes[s]
            del free[s]
    return out


def test_mix(spark, odd, none):
    r = random.Random(3)
    rows = [(i, prose(r.randint(0, 60), i), "en", ["hot", "b", "c", None, "d"][min(int(r.expovariate(0.9)), 4)]) for i in range(800)]
    docs = table(spark, rows)
    got = source_mix.mix_decisions(docs, rows_per_bucket=20).toPandas()
    sizes = {}
    for _, t, _, s in rows:
        sizes[s] = sizes.get(s, 0) + len(re.findall(r"[^\x20\x09-\x0D]+", t))
    targets = water(sizes)
    got["source"] = got["source"].where(got["source"].notna(), None)
    for s, part in got.groupby("source", dropna=False):
        s = None if not isinstance(s, str) else s
        assert part["target"].iloc[0] == pytest.approx(targets[s]) and (part["source_size"] == sizes[s]).all()
        assert abs(part["taken"].sum() - targets[s]) <= part["size"].max()
    assert (got["taken"] <= 3 * got["size"]).all() and abs(got["taken"].sum() - sum(sizes.values())) <= 60
    # Not the buckets and not the partitions decide.
    again = source_mix.mix_decisions(docs.repartition(7), rows_per_bucket=10_000).toPandas()
    assert dict(zip(got["doc_id"], got["taken"])) == dict(zip(again["doc_id"], again["taken"]))
    mixed = source_mix.mix_sources(odd)
    assert mixed.columns == odd.columns
    assert source_mix.mix_decisions(odd).count() == odd.count() and source_mix.mix_decisions(none).count() == 0 and source_mix.mix_sources(none).count() == 0


def test_line_dedup(spark, odd, none):
    base = prose(40, 9)
    near = base.replace(base.split()[20], "zz", 1)
    far = prose(40, 10)
    docs = table(spark, [(1, f"{base}\nshared\n\nown", "en", "a"), (2, f"{near}\nshared\nother", "en", "a"), (3, f"{far}\n{base}", "en", "a"), (4, base, "en", "a")])
    gone = {(r["doc_id"], x["line"]): (x["keeper_doc"], x["keeper_line"]) for r in line_dedup.removed_lines(docs).collect() for x in r["removed"]}
    assert gone == {(2, 0): (1, 0), (2, 1): (1, 1), (3, 1): (1, 0), (4, 0): (1, 0)}
    kept = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(docs).collect()}
    assert kept == {1: f"{base}\nshared\n\nown", 2: "other", 3: far}
    out = line_dedup.dedup_lines(odd)
    assert out.columns == odd.columns
    ids = [r["doc_id"] for r in out.collect()]
    assert 2 not in ids and {1, 3, 4, 5, 6, 7} <= set(ids) and ids.count(None) == 2
    assert line_dedup.dedup_lines(none).count() == 0
    plan = line_dedup.with_removed(docs)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_line_dedup_against_brute_force(spark):
    r = random.Random(8)
    lines = [prose(r.randint(5, 50), k) for k in range(60)]
    for k in range(120):  # families of edited lines
        w = lines[r.randrange(60)].split()
        for _ in range(r.choice((1, 1, 2, 6))):
            w[r.randrange(len(w))] = r.choice(WORDS)
        lines.append(" ".join(w))
    docs = table(spark, [(i, "\n".join(lines[i * 4 : i * 4 + 4]), "en", "a") for i in range(45)])
    sets = [{x[i : i + 10] for i in range(len(x) - 9)} or {x} for x in lines]
    up = list(range(len(lines)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(lines)):
        for b in range(a):
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                up[max(find(a), find(b))] = min(find(a), find(b))
    want = sum(find(k) != k for k in range(len(lines)))
    got = sum(len(x["removed"]) for x in line_dedup.removed_lines(docs).collect())
    assert want * 0.95 <= got <= want


def test_line_dedup_compares_all_of_large_buckets(spark, monkeypatch):
    """Families of lines that share one stretch are put into one bucket of 900; every pair alike is joined, also over blocks."""
    r = random.Random(12)
    common, lines = prose(26, 700), []
    for k in range(300):
        own = prose(24, 1000 + k).split()
        for _ in range(3):
            w = list(own)
            w[r.randrange(12)] = r.choice(WORDS)
            w[12 + r.randrange(12)] = r.choice(WORDS)
            lines.append(f"{common} {' '.join(w)}")
    lines = sorted(set(lines))
    docs = table(spark, [(i, x, "en", "a") for i, x in enumerate(lines)])
    signed = line_dedup.band_keys
    monkeypatch.setattr(line_dedup, "band_keys", lambda rows: signed(rows).withColumn("keys", F.array(F.lit(7).cast("long"))))
    monkeypatch.setattr(line_dedup, "BLOCK", 100, raising=False)
    sets = [{x[i : i + 10] for i in range(len(x) - 9)} for x in lines]
    edges = {(a, b) for b in range(len(lines)) for a in range(b) if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    up = list(range(len(lines)))
    for a, b in edges:
        x, y = sorted((up[a], up[b]))
        up = [x if u == y else u for u in up] if x != y else up
    got = {x["doc_id"]: x["removed"][0]["keeper_doc"] for x in line_dedup.removed_lines(docs).collect()}
    assert got == {i: u for i, u in enumerate(up) if u != i}


def test_line_dedup_bounds_pairs_of_large_buckets(spark, monkeypatch):
    """In a bucket of lines that share much but seldom enough, every pair alike is proposed, once, and few others are; sketches let nearly all pass."""
    monkeypatch.setattr(line_dedup, "BLOCK", 50)
    r, lines = random.Random(44), []
    own = prose(60, 7700).split()
    for k in range(120):
        w = list(own)
        for _ in range(r.choice((1, 3, 4, 5))):
            w[r.randrange(60)] = prose(1, 9000 + r.randrange(1000))[::-1]
        lines.append(" ".join(w))
    lines = sorted(set(lines))
    rows = spark.createDataFrame(list(enumerate(lines)), "uid long, line string")
    crowd = rows.select("uid", F.explode(F.array(*[F.lit(k).cast("long") for k in (7, 8)])).alias("key"), F.col("uid").alias("root"), F.lit(len(lines)).cast("long").alias("size"))
    got = [(x["a"], x["b"]) for x in line_dedup.unjoined(crowd, line_dedup.mapped(crowd, rows)).collect()]
    sets = [{x[i : i + 10] for i in range(len(x) - 9)} for x in lines]
    like = {(a, b): len(sets[a] & sets[b]) / len(sets[a] | sets[b]) for b in range(len(lines)) for a in range(b)}
    assert len(got) == len(set(got)) and {p for p, j in like.items() if j >= 0.8} <= set(got)
    assert min(like[p] for p in got) > 0.7 and len(got) < 0.5 * sum(j > 0.4 for j in like.values())


def test_line_dedup_signs_all_shingles(spark, monkeypatch):
    """Minimum hashes are over every shingle of a line of any length, however many a generated row holds, and signing has no second pass for some lines."""
    rows = spark.createDataFrame([(k, prose(n, 60 + k)) for k, n in enumerate((2, 3, 20, 60, 200))] + [(9, "ab" * 200)], "uid long, line string").where(F.length("line") >= 10)
    each = rows.select("uid", F.explode(line_dedup.shingles(F.col("line"))).alias("h"))
    with line_dedup.unchecked(spark):
        want = {(x["uid"], x["m"]) for x in each.groupBy("uid").agg(F.min(F.shiftright(F.col("h") * F.lit(random.Random(4).getrandbits(62) | 1), 32)).alias("m")).collect()}
    for step in (2, 7, 8):
        monkeypatch.setattr(line_dedup, "STEP", step)
        assert {(x["uid"], x["m0"]) for x in line_dedup.signatures(rows).collect()} == want
    assert sorted(x["uid"] for x in line_dedup.band_keys(rows).collect()) == sorted(u for u, _ in want)


def test_line_dedup_shuffles_few_texts(spark):
    """Lines are sifted by the bitmap before the join that shuffles them, and the query's last join carries no texts."""

    def join_of(df):
        node = df._jdf.queryExecution().optimizedPlan()
        while node.nodeName() != "Join":
            node = node.children().head()
        return node

    docs = table(spark, [(1, "a line that is here twice\nx", "en", "a"), (2, "a line that is here twice", "en", "a")])
    lines = line_dedup.lines_of(docs)
    assert "_word" not in join_of(line_dedup.texts_of(line_dedup.ends_of(lines.select(F.col("uid").alias("a"), F.col("uid").alias("b"))), lines)).condition().toString()
    folder = scratch_path(spark, "docs")
    docs.write.parquet(f"{folder}/documents.parquet")
    out = line_dedup.op4_line_dedup(spark, folder)
    held = join_of(out).left().output().mkString(",")
    assert "n_lines" in held and "text" not in held
    assert sorted(map(tuple, out.collect())) == [(1, 2, 0, ""), (2, 1, 1, "0:1:0")]


def test_line_dedup_of_long_tokens_and_repeats(spark):
    """Pairs of similarity 0.8 and a little more: lines of one unbroken token, of three, and lines that repeat few shingles."""
    r, pairs = random.Random(21), []
    cut = lambda x: {x[i : i + 10] for i in range(len(x) - 9)}
    for k in range(360):
        x = "".join(r.choice("abcdefghijklmnopqrstuvwxyz0123456789") for _ in range(r.randint(150, 300)))
        x = x if k % 3 == 0 else f"{x[:60]} {x[60:110]} {x[110:160]}" if k % 3 == 1 else x[:60] * r.randint(2, 4)
        y = x
        while True:
            i = r.randrange(len(y))
            z = y[:i] + "#" + y[i + 1 :]
            if len(cut(x) & cut(z)) < 0.8 * len(cut(x) | cut(z)):
                break
            y = z
        if y != x:
            pairs.append((x, y))
    docs = table(spark, [(2 * i + k, x, "en", "a") for i, p in enumerate(pairs) for k, x in enumerate(p)])
    got = {(x["doc_id"], x["removed"][0]["keeper_doc"]) for x in line_dedup.removed_lines(docs).collect()}
    assert all(b == a - 1 and a % 2 for a, b in got) and len(pairs) > 250 and len(got) >= 0.985 * len(pairs)


def test_passages(spark, odd, none):
    passage = prose(55, 77)
    clean = [(i, prose(120, 200 + i), "en", "a") for i in range(20, 30)]
    hosts = [(i, f"{prose(40, 300 + i)} {passage} {prose(30, 400 + i)}\n{prose(20, 500 + i)}", "en", "a") for i in range(5)]
    paragraph = prose(90, 88)
    words = paragraph.split()
    words[3] = "edited"
    fuzzy = [(10, f"{paragraph}\n{prose(10, 1)}", "en", "a"), (11, f"{prose(9, 2)}\n{' '.join(words)}", "en", "a")]
    docs = table(spark, clean + hosts + fuzzy)
    got = {r["doc_id"]: r for r in passage_dedup.dedup_passages(docs).collect()}
    assert all(got[i]["n_cut"] == 0 and got[i]["class_id"] == i for i, *_ in clean)
    assert got[0]["n_cut"] == 0 and all(got[i]["n_cut"] > 0 and got[i]["class_id"] == 0 for i in range(1, 5))
    assert got[11]["n_cut"] == 1 and got[11]["class_id"] == 10 and got[11]["chars_cut"] == len(" ".join(words))
    for i, t, *_ in hosts[1:]:
        assert all(t[s["start"] : s["end"]] in passage for s in got[i]["spans"])
    cut = passage_dedup.cut_spans(docs, passage_dedup.dedup_passages(docs))
    assert {r["doc_id"]: r["text"] for r in cut.collect()}[11] == fuzzy[1][1].replace(" ".join(words), "")
    assert passage_dedup.dedup_passages(odd).count() == odd.count() and passage_dedup.dedup_passages(none).count() == 0


def test_passages_are_cut_whole(spark):
    """A planted run is cut from its first word to its last wherever it stands, in copies and within one text; what is around it stays."""
    runs = {n: prose(n, 3000 + n) for n in (51, 60, 100, 200)}
    rows, want = [], {}
    for n, run in runs.items():
        for k in range(3):
            head, tail = f"head{n}{k} \u00e9 {prose(30, 10 * n + k)} h{n}{k}", f"t{n}{k} {prose(30, 10 * n + k + 5)}"
            rows.append((10 * n + k, f"{head} {run}\n{tail}", "en", "a"))
            want[10 * n + k] = [] if k == 0 else [run]
    twice = prose(70, 3999)
    rows += [(7000 + k, f"a {twice} b\n{prose(25, 4000)} c {twice} d", "en", "a") for k in (0, 1)]  # one text that repeats a run, and a copy of it
    want[7000], want[7001] = [twice], [rows[-1][1]]
    docs = table(spark, rows)
    texts = {i: t for i, t, *_ in rows}
    got = {r["doc_id"]: [texts[r["doc_id"]][s["start"] : s["end"]] for s in r["spans"]] for r in passage_dedup.dedup_passages(docs).collect()}
    assert got == want


def test_short_and_wrapped_paragraphs(spark):
    """Equal paragraphs of any length, near ones of few words, and paragraphs wrapped to other widths are found."""
    wrap = lambda t, n: "\n".join(" ".join(t.split()[i : i + n]) for i in range(0, len(t.split()), n))
    equal = [prose(n, 5000 + n) for n in (1, 3, 8, 19, 20, 30, 40, 49)]
    near = prose(40, 5100)
    wrapped = prose(200, 5200)
    edited = wrapped.split()
    for k in range(7, 200, 70):
        edited[k] = f"edit{k}"
    rows = [(0, "\n\n".join([*equal, near, wrap(wrapped, 12)]), "en", "a")]
    rows += [(10 + k, f"own{k} {prose(15, 5300 + k)}\n{x}\nmine{k} {prose(15, 5400 + k)}", "en", "a") for k, x in enumerate(equal)]
    rows += [(30, f"own {prose(15, 5500)}\nfirst {near.split(' ', 1)[1]}\nmine {prose(15, 5501)}", "en", "a")]
    rows += [(31, f"own {prose(15, 5502)}\n\n{wrap(' '.join(edited), 9)}\n\nmine {prose(15, 5503)}", "en", "a")]
    got = {r["doc_id"]: [(s["start"], s["end"]) for s in r["spans"]] for r in passage_dedup.dedup_passages(table(spark, rows)).collect()}
    texts = {i: t for i, t, *_ in rows}
    for i, t in texts.items():
        assert [t[a:b] for a, b in got[i]] == ([] if i == 0 else [t.split("\n\n")[1]] if i == 31 else [t.split("\n")[1]])


def shingles(t):
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", t or "") if x]
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())


def test_fingerprints(spark, odd, none):
    got = fingerprints.edited_fingerprints(odd, keep_text=True).withColumns({"near": fingerprints.resemblance(F.col("own"), F.col("edited.sketch")), "far": fingerprints.resemblance(F.col("own"), F.col("next"))}).collect()
    rows = sorted(((r["doc_id"], r["text"] or "") for r in odd.select("doc_id", "text").collect()), key=lambda x: (x[0] is not None, x[0] or 0))
    assert len(got) == len(rows)
    follow = {i: rows[(k + 1) % len(rows)][1] for k, (i, _) in enumerate(rows) if i not in (None, 2)}
    for r in got:
        if r["doc_id"] in (None, 2):
            continue
        text = next(t for i, t in rows if i == r["doc_id"])
        n = len(text) // 4
        edited = text[: len(text) - n] + follow[r["doc_id"]][:n]
        if r["doc_id"] == 9:  # the last: next is the first row, one of the two with a null id
            assert r["edited"]["text"] in {text[: len(text) - n] + t[:n] for i, t in rows if i is None}
            continue
        assert r["edited"]["text"] == edited and r["edited"]["sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        a, b = shingles(text), shingles(edited)
        assert abs(r["near"] - (len(a & b) / len(a | b) if a | b else 1.0)) < 0.2
    texts = {(r["doc_id"], r["n_chars"]): tuple(r["own"]) for r in got}
    assert texts[(1, len(prose(80, 1)))] == texts[(2, len(prose(80, 1)))]
    assert fingerprints.edited_fingerprints(none).count() == 0
    plan = fingerprints.edited_fingerprints(odd)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_sketches_merge(spark):
    a, b = prose(900, 1), prose(700, 1) + " " + prose(600, 2)
    df = spark.createDataFrame([(a, b, 1)], "a string, b string, k int").withColumns({"x": fingerprints.sketch(F.col("a")), "y": fingerprints.sketch(F.col("b"))})
    r = df.select(fingerprints.resemblance(F.col("x"), F.col("y")), fingerprints.containment(F.col("x"), F.col("y")), fingerprints.distinct_shingles(F.col("x")), fingerprints.merge(F.col("x"), F.col("y"))).first()
    sa, sb = shingles(a), shingles(b)
    assert r[0] == pytest.approx(len(sa & sb) / len(sa | sb), abs=0.15) and r[1] == pytest.approx(len(sa & sb) / len(sa), abs=0.2) and r[2] == pytest.approx(len(sa), rel=0.3)
    parts = df.select("k", F.col("x").alias("sketch")).unionByName(df.select("k", F.col("y").alias("sketch")))
    assert fingerprints.merged_sketches(parts, ["k"]).first()["sketch"] == r[3]


def test_pieces(spark, odd, none):
    from cellweave import _tokenizer_assets

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    extra = table(spark, [(20, "  two  spaces ▁ sign\n\n", "en", "a"), (21, "\U0001f600 日本語 " + "x" * 300 + "ü͸", "en", "a")])
    docs = odd.unionByName(extra, allowMissingColumns=True)
    out = piece_sampling.sample_pieces(docs, path, ["doc_id"])
    rows = out.collect()
    assert len(rows) == docs.count() and all(r["lossless"] for r in rows)
    again = piece_sampling.sample_pieces(docs.repartition(5), path, ["doc_id"]).collect()
    assert sorted((str(r["doc_id"]), r["ids_sha256"]) for r in rows) == sorted((str(r["doc_id"]), r["ids_sha256"]) for r in again)
    other = piece_sampling.sample_pieces(docs, path, ["doc_id"], seed=12).collect()
    assert {r["ids_sha256"] for r in rows} != {r["ids_sha256"] for r in other}
    back = piece_sampling.decode_pieces(out, path, ["doc_id"]).collect()
    assert sorted((str(r["doc_id"]), r["text"]) for r in back) == sorted((str(r["doc_id"]), r["text"] or "") for r in docs.collect())
    assert piece_sampling.sample_pieces(none, path, ["doc_id"]).count() == 0


def test_piece_samples_follow_their_weights():
    from cellweave import _tokenizer_assets

    lattice = piece_sampling.PieceLattice(_tokenizer_assets.path("piece_bpe_32k.model"))
    word = "then"
    ways = {}

    def walk(i, ids, p):
        if i == len(word):
            ways[tuple(ids)] = p
        for j in range(i + 1, len(word) + 1):
            k = lattice.by_text.get(word[i:j])
            if k is not None:
                walk(j, [*ids, k], p * lattice.weight[k])

    walk(0, [], 1.0)
    # After a line end a word has no space before it, so its lattice is that of the word alone.
    n, seen = 6000, {}
    for ids in lattice.encode(["\n" + word] * n, np.arange(n).astype(np.uint64)):
        tail = tuple(ids[2:].tolist())
        seen[tail] = seen.get(tail, 0) + 1
    total = sum(ways.values())
    assert set(seen) <= set(ways)
    for way, p in ways.items():
        assert seen.get(way, 0) / n == pytest.approx(p / total, abs=0.03)
    long_way = lattice.sample_long(" " + "ab" * 60, 5)
    assert lattice.decode(lattice.spell(np.array(long_way, np.int64))) == "ab" * 60


def test_search(spark):
    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in rng.normal(size=6)]) for i in range(700)]
    rows += [(100, rows[3][1]), (701, rows[3][1]), (702, None), (703, [1.0, float("nan")] * 3), (704, [1.0, None] * 3), (None, rows[5][1]), (800, [2.0, 3.0]), (801, [1.0, 1.0]), (900, [])]
    vectors = metric_search.quantized(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    got = metric_search.search_index(vectors.where("vec_id % 100 = 0"), metric_search.build_index(vectors, shard_rows=150), k=5, block=3).collect()
    fine = [(i, [int(np.floor(1024 * x)) for x in v]) for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v)]
    table_ = {}
    for r in got:
        table_.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    for q in (0, 200, 600, 800):
        x = next(v for i, v in fine if i == q)
        best = sorted((-sum(a * b for a, b in zip(x, v)), i) for i, v in fine if i != q and len(v) == len(x))[:5]
        assert sorted(table_[q]) == [(k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert metric_search.build_index(vectors.limit(0)).count() == 0
    assert metric_search.search_index(vectors.limit(0), metric_search.build_index(vectors.limit(0))).count() == 0


def test_tree_bounds_save_distances():
    rng = np.random.default_rng(2)
    centers = rng.normal(size=(40, 8)) * 50
    points = np.concatenate([c + rng.normal(size=(100, 8)) for c in centers])
    tree = metric_search.MTree(points, page=32)
    q = points[7] + 0.01
    d = np.sqrt(((points - q) ** 2).sum(1))
    found, done, saved = tree.search(q, 10, lambda rows: [((float(d[r]), int(r)), int(r)) for r in rows])
    assert found == np.argsort(d, kind="stable")[:10].tolist() and done < len(points) / 4 and saved > 0


def test_pii(spark, odd, none):
    texts = {
        30: "mail a.b+c@x-y.example.co.uk, x@y or a@b.c@d.ef",
        31: "hosts 10.0.0.1 and 999.1.1.1 and 1.2.3.4.5",
        32: "card 4111 1111 1111 1111, not 4111 1111 1111 1112; twice 4465758382889437 4465758382889437",
        33: "call +1 (743) 555-3824 or +12",
        34: "iban DE89 3704 0044 0532 0130 00 not DE88 3704 0044 0532 0130 00",
    }
    docs = table(spark, [(i, t, "en", "a") for i, t in texts.items()])
    got = {r["id"]: [(s["kind"], texts[r["id"]][s["start"] : s["end"]], s["base"]) for s in r["spans"]] for r in pii.find_pii(docs).collect()}
    assert got[30] == [("email", "a.b+c@x-y.example.co.uk", True), ("email", "a@b.c", True)]
    assert got[31] == [("ip", "10.0.0.1", True), ("ip", "1.2.3.4", True)]
    assert got[32] == [("card", "4111 1111 1111 1111", True), ("card", "4465758382889437", False), ("card", "4465758382889437", False)]
    assert got[33] == [("phone", "+1 (743) 555-3824", True)]
    assert [x for x in got[34] if x[0] == "iban"] == [("iban", "DE89 3704 0044 0532 0130 00", False)]
    scores = {r["id"]: r["spans"][0]["score"] for r in pii.find_pii(docs).collect()}
    assert scores[32] > pii.BASE_SCORE["card"]  # the word card stands before it
    assert pii.find_pii(odd).count() == odd.count() and pii.find_pii(none).count() == 0


def test_pii_base_is_the_plain_pattern():
    """The guarded search for addresses finds what the plain pattern does, on random text of its own characters."""
    r = random.Random(1)
    finder = pii.Finder()
    for _ in range(3000):
        t = "".join(r.choice("ab@@..-+% é1") for _ in range(r.randint(0, 30)))
        assert [m.span() for m in finder.emails(t)] == [m.span() for m in re.finditer(pii.EMAIL, t)], t


def test_ngram_join(spark, odd, none):
    texts = [prose(120, 50 + k) for k in range(30)]
    r = random.Random(2)
    for k in range(60):
        w = texts[r.randrange(30)].split()
        for _ in range(r.choice((1, 2, 3, 9))):
            w[r.randrange(len(w))] = r.choice(WORDS)
        texts.append(" ".join(w))
    docs = table(spark, [(i, t, "en", "a") for i, t in enumerate(texts)] + [(500, texts[3], "en", "a")])
    got = {x["doc_id"]: x for x in ngram_join.ngram_classes(docs).collect()}
    sets = [shingles(t) for t in texts]
    near = lambda a, b: len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])
    up = list(range(len(texts)))
    for a in range(len(texts)):
        assert got[a]["n_links"] == sum(near(a, b) for b in range(len(texts)) if b != a)
        for b in range(a):
            if near(a, b):
                x, y = sorted((up[a], up[b]))
                up = [x if u == y else u for u in up]
    assert all(got[a]["class_id"] == up[a] for a in range(len(texts)))
    assert got[500]["copy_id"] == 3 and got[3]["n_copies"] == 2
    kept = ngram_join.keep_one_of_each(docs)
    assert sorted(x["doc_id"] for x in kept.collect()) == sorted(set(up))
    classes = {str(x["doc_id"]): x for x in ngram_join.ngram_classes(odd).collect()}
    assert classes["9"]["class_id"] == 1 and classes["2"]["n_copies"] == 3 and classes["4"]["n_links"] == 0
    assert ngram_join.ngram_classes(odd).count() == odd.count() and ngram_join.ngram_classes(none).count() == 0


def test_large_groups_meet_in_blocks(spark):
    from cellweave.llm import minhash

    base = prose(200, 60).split()
    texts = []
    for k in range(90):
        w = list(base)
        w[2 * k] = f"edit{k}"
        texts.append(" ".join(w))
    docs = table(spark, [(i, t, "en", "a") for i, t in enumerate(texts)])
    keep = minhash.BLOCK
    try:
        minhash.dealt.__defaults__ = (16,)
        got = ngram_join.ngram_classes(docs).collect()
    finally:
        minhash.dealt.__defaults__ = (keep,)
    assert {r["class_id"] for r in got} == {0} and {r["n_links"] for r in got} == {89}


def test_bands():
    b = Bands.tuned(0.8, 0.9995, 8)
    assert 1 - (1 - 0.8**b.rows) ** b.count >= 0.9995 > 1 - (1 - 0.8**b.rows) ** (b.count - 1)
    rng = np.random.default_rng(3)
    shared, m = rng.integers(0, 2**64, 800, dtype=np.uint64), masks(400)
    x, y = signature(np.concatenate([shared, rng.integers(0, 2**64, 100, dtype=np.uint64)]), m), signature(np.concatenate([shared, rng.integers(0, 2**64, 100, dtype=np.uint64)]), m)
    assert (x == y).mean() == pytest.approx(0.8, abs=0.07)


def test_one_row_of_each_class_stays(spark):
    """Repeated rows, ids with two texts and null ids: of each class just one row stays."""
    a, b, c, d = (prose(60, 8000 + k) for k in range(4))
    rows = [(1, a), (1, a), (2, a), (1, b), (3, b), (None, c), (None, c), (None, d), (4, d), (5, d)]
    rows += [(0, b), (0, a + " x")]  # the smallest id holds near copies of two classes
    kept = [(r["doc_id"], r["text"]) for r in ngram_join.keep_one_of_each(table(spark, [(i, t, "en", "a") for i, t in rows])).collect()]
    assert sorted(kept, key=str) == sorted([(0, a + " x"), (0, b), (None, c), (4, d)], key=str)


def test_all_languages_are_taught(spark):
    docs = table(spark, [(i, f"{prose(12, i)} {i}", f"l{i:02d}", "a") for i in range(70)])
    _, y, langs = language_id.training_windows(docs)
    assert langs == [f"l{i:02d}" for i in range(70)] and set(y.tolist()) == set(range(70))


def test_lengths_of_vectors_are_not_capped(spark, monkeypatch):
    """No length of vector is left out of the index by a limit."""
    rows = [(i, [float(i)] * (1 + i % 5)) for i in range(50)]
    vectors = metric_search.quantized(spark.createDataFrame(rows, "vec_id long, embedding array<float>"))
    monkeypatch.setattr(type(vectors), "limit", lambda self, n: self.where("false"))
    index = metric_search.build_index(vectors).select("dims").collect()
    assert sorted(r["dims"] for r in index) == [1, 2, 3, 4, 5]


def test_recall_by_length_of_text():
    """Pairs of Jaccard 0.8 meet in a band and pass the sketch as often for a few shingles as for many, and estimates spread like independent draws."""
    b, rng = Bands.tuned(0.8, 0.9995, 8), np.random.default_rng(7)
    m = masks(b.hashes)
    for union in (10, 20, 40, 60, 100):
        found, estimates = 0, []
        for _ in range(500):
            h = rng.integers(0, 2**64, union, dtype=np.uint64)
            shared, half = round(0.8 * union), (union - round(0.8 * union)) // 2
            x, y = signature(h[: shared + half], m), signature(np.concatenate([h[:shared], h[shared + half :]]), m)
            near = ((x & 255) == (y & 255)).mean() >= b.doubtful * (1 - 1 / 256) + 1 / 256
            found += bool(near and (x == y).reshape(b.count, b.rows).all(axis=1).any())
            estimates.append((x == y).mean())
        assert found >= 497 and np.std(estimates) < 0.026


def test_pipeline(spark, odd, none):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    before = docs
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, before, "/root/testdata/sf0.001")
        if name != "piece_encoding":
            assert out.columns == docs.columns
        path = scratch_path(spark, name)
        out.write.parquet(path)
        before = spark.read.parquet(path)
    assert before.where("not lossless").count() == 0 and before.count() > 100
    for table_ in (odd.select(docs.columns), none.select(docs.columns)):
        for _, stage in corpus_pipeline.STAGES:
            stage(spark, table_, "").count()
