"""The training-data operators against brute force on small tables with nulls, blanks, ties, repeats and clashing columns."""

import hashlib
import itertools
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from coalval.llm import bpe, chat, decontaminate, exact_dedup, language_id, partenum_join, substring_dedup, suffix_dedup, toxicity, warc

SCHEMA = "doc_id long, text string, spans string, bucket int, hits int, u int, id string"


def rows():
    rng = random.Random(5)
    words = [a + b for a in "bcdfg" for b in ("a", "e", "io", "É", "x1")]
    base = [" ".join(rng.choice(words) for _ in range(n)) for n in (3, 40, 90, 300)]
    out = [None, "", "  \n ", "a", *base, base[1], base[2] + " tail " + base[1], base[3].replace(" ba ", " zz ", 1), base[3].upper(), "x " * 200, base[0]]
    return list(enumerate(out, 3))


def frame(spark, data):
    return spark.createDataFrame([(i, t, "s", 1, 2, 3, "x") for i, t in data], SCHEMA)


def got(df, *cols):
    return {r["doc_id"]: tuple(r[c] for c in cols) for r in df.collect()}


def test_exact(spark):
    data = rows()
    want = {}
    for i, t in data:
        same = [j for j, s in data if (s or "") == (t or "")]
        want[i] = (max(same), len(same), i == max(same))
    assert got(exact_dedup.exact_dedup(frame(spark, data)), "keep_id", "group_size", "kept") == want
    assert exact_dedup.exact_dedup(frame(spark, [])).count() == 0


def brute(data, cut, n, join, spans=False):
    seen, out = set(), {}
    for i, t in data:
        w = cut(t or "")
        gone = [False] * len(w)
        for s in range(len(w) - n + 1):
            k = tuple(w[s : s + n])
            if k in seen:
                gone[s : s + n] = [True] * n
            seen.add(k)
        out[i] = (len(w), sum(gone), hashlib.sha256(join([x for x, g in zip(w, gone) if not g])).hexdigest())
        if spans:
            out[i] += (sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone)),)
    return out


def test_substring(spark):
    data = rows()
    want = brute(data, lambda t: re.findall(r"[^\x20\x09-\x0D]+", t), 20, lambda w: " ".join(w).encode())
    assert got(substring_dedup.substring_dedup(frame(spark, data)), "n_words", "n_removed", "kept_sha256") == want
    assert substring_dedup.substring_dedup(frame(spark, [])).count() == 0


def test_suffix(spark):
    data = rows()
    want = brute(data, lambda t: list(t.encode()), 100, bytes, spans=True)
    assert got(suffix_dedup.suffix_dedup(frame(spark, data)), "n_bytes", "n_removed", "kept_sha256", "n_spans") == want
    assert suffix_dedup.suffix_dedup(frame(spark, [])).count() == 0


def test_factors():
    rng = np.random.default_rng(1)
    for _ in range(50):
        d, depth = rng.integers(0, 3, rng.integers(1, 60)), int(rng.integers(1, 12))
        long, _ = suffix_dedup.previous_factors(d, depth)
        for i in range(len(d)):
            best = 0
            for j in range(i):
                k = 0
                while i + k < len(d) and k < depth and d[i + k] == d[j + k]:
                    k += 1
                best = max(best, k)
            assert best == long[i]


def test_classes(spark):
    data = rows() + [(100 + k, " ".join(f"w{j if j != 7 * k else 1000 + k}" for j in range(120))) for k in range(30)]
    sets = {}
    for i, t in data:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        sets[i] = {tuple(w[s : s + 5]) for s in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets}
    for _ in range(len(sets)):
        for i, s in sets.items():
            for j, t in sets.items():
                if s & t and 100 * len(s & t) >= 80 * len(s | t):
                    root[i] = root[j] = min(root[i], root[j])
    want = {i: (len(s), root[i]) for i, s in sets.items()}
    assert got(partenum_join.similarity_classes(frame(spark, data)), "n_shingles", "component_id") == want


def test_classes_of_hot_groups(spark):
    """Groups that share most shingles without a link, words that collide under polynomial hashes, repeated and null ids."""
    rng = random.Random(8)
    line = [f"c{j}" for j in range(60)]
    data = [(k, " ".join(line + [f"u{k}_{j}" for j in range(30)])) for k in range(60)]  # alike, but under the threshold
    data += [(100 + k, " ".join(line + [f"v{j if j != k % 5 else 1000 + k}" for j in range(60)])) for k in range(20)]  # linked
    a, b = "a", "b"
    for _ in range(10):
        a, b = a + b, b + a  # complementary words
    data += [(200, f"v w {a} x y"), (201, f"v w {b} x y"), (202, f"V w {a}  x y"), (203, "one two"), (204, "one  TWO"), (205, "two one")]
    sets = {}
    for i, t in data:
        w = t.lower().split()
        sets[i] = {tuple(w[s : s + 5]) for s in range(max(1, len(w) - 4))}
    root = {i: i for i in sets}
    for _ in range(3):
        for i, s in sets.items():
            for j, t in sets.items():
                if 100 * len(s & t) >= 80 * len(s | t):
                    root[i] = root[j] = min(root[i], root[j])
    assert root[200] == root[202] != root[201] and root[203] == root[204] != root[205] and root[0] != root[1]
    more = [(203, "one two"), (None, "one two three four five six"), (None, None)]
    docs = spark.createDataFrame(rng.sample(data + more, len(data) + len(more)), "doc_id long, text string")
    out = sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["n_shingles"], r["component_id"] if r["component_id"] is not None else -1) for r in partenum_join.similarity_classes(docs).collect())
    assert out == sorted([(i, len(s), root[i]) for i, s in sets.items()] + [(203, 1, 203), (-1, 2, -1), (-1, 0, -1)])
    wide, partenum_join.WIDE = partenum_join.WIDE, 1
    try:  # refinement by further partitions of the domain
        again = sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["n_shingles"], r["component_id"] if r["component_id"] is not None else -1) for r in partenum_join.similarity_classes(docs).collect())
    finally:
        partenum_join.WIDE = wide
    assert again == out
    assert partenum_join.similarity_classes(docs.limit(0)).count() == 0
    clash = docs.where("doc_id >= 200").selectExpr("*", "'x' AS component_id", "1 AS body", "2 AS root")
    kept = partenum_join.keep_first(clash)
    assert kept.columns == clash.columns and sorted(r["doc_id"] for r in kept.collect()) == [200, 201, 203, 203, 205]


def test_decontaminate(spark):
    data = rows()
    bench = spark.createDataFrame([(1, data[6][1]), (2, "a"), (3, None), (4, data[6][1])], "item_id long, text string")
    out = got(decontaminate.contamination(frame(spark, data), bench), "n_words", "n_hit", "items", "contaminated")
    assert out[data[6][0]] == (90, 90, ["1", "4"], True)
    assert out[3] == (0, 0, [], False)
    assert out[6] == (1, 1, ["2"], True)
    assert decontaminate.contamination(frame(spark, data), bench, max_grams=1).orderBy("doc_id").collect() == decontaminate.contamination(frame(spark, data), bench).orderBy("doc_id").collect()
    kept = got(decontaminate.decontaminate(frame(spark, data), bench, "spans"), "text")
    assert kept[3] == (None,) and kept[data[6][0]] == ("",) and kept[data[7][0]] == (data[7][1],)


def test_bpe(spark):
    tokenizers = pytest.importorskip("tokenizers")
    path = bpe.public_vocabulary()
    t = tokenizers.Tokenizer.from_file(path)
    data = rows() + [(50, "Don't <|endoftext|> ΑΣ İ ßẞ 中文　" + "a" * 3000)]
    for r in bpe.bpe_encode(frame(spark, data), path).collect():
        want = t.encode(dict(data)[r["doc_id"]] or "", add_special_tokens=False).ids
        assert r["ids"] == want and r["decoded"] == t.decode(want, skip_special_tokens=False)


def test_language(spark):
    texts = [b"the cat and the dog " * 5, b"der hund und die katze " * 5] * 40
    model = language_id.train(texts, ["en", "de"] * 40)
    out = got(language_id.identify(frame(spark, [(1, "the dog"), (2, "die katze und"), (3, None), (4, "123 !"), (5, "")]), model), "lang_pred", "rejected")
    assert out[1][0] == "en" and out[2][0] == "de" and out[3] == out[4] == out[5] == ("und", True)


def test_toxicity(spark):
    rng = random.Random(1)
    plain = ["tree", "house", "river", "stone", "cloud", "table", "green", "seven"]
    texts, labels = [], []
    for k in range(200):
        w = [rng.choice(plain) for _ in range(20)]
        if k % 2:
            w[rng.randrange(20)] = rng.choice(["blockhead", "numbskull"])
        texts.append(" ".join(w) + ".")
        labels.append(k % 2)
    model = toxicity.train(texts, labels, landmarks=10)
    data = [(1, "green tree blockhead."), (2, "green tree house."), (3, "you b l o c k h e a d"), (4, "block-he.ad stone"), (5, None), (6, "")]
    out = got(toxicity.score_toxicity(frame(spark, data), model), "score")
    assert min(out[1], out[3]) > max(out[2], out[5]) and out[4] > out[2] and out[5] == out[6]


def test_subsequence_kernel_by_enumeration():
    from itertools import combinations

    def direct(s, t, n, decay):
        pairs = ((a, b) for a in combinations(range(len(s)), n) for b in combinations(range(len(t)), n))
        return sum(decay ** (a[-1] - a[0] + 1 + b[-1] - b[0] + 1) for a, b in pairs if all(s[i] == t[j] for i, j in zip(a, b, strict=True)))

    words = ["", "ab", "abc", "aabcb", "xyxyx", "b-a-c", "cabbage"]
    got_ = toxicity.subsequence_kernel(words, words)
    for i, s in enumerate(words):
        assert abs(toxicity.self_kernel([s])[0] - direct(s, s, 3, 0.6)) < 1e-9
        for j, t in enumerate(words):
            assert abs(got_[i, j] - direct(s, t, 3, 0.6)) < 1e-5


def test_learned_operators_edges(spark, tmp_path):
    """Empty tables, one label alone, repeated and null ids, clashing columns, and held-out accuracy on a fixture."""
    rng = random.Random(2)
    words = {"en": "the cat and a dog went home with some bread".split(), "de": "der hund und die katze gehen nach hause mit brot".split(), "xx": "zq wq kq pq".split()}
    data = [(i, " ".join(rng.choice(words[x]) for _ in range(30)), x) for i, x in enumerate(["en", "de"] * 150 + ["xx"] * 6)]
    docs = spark.createDataFrame(data + [(0, data[0][1], "en"), (None, "the dog", None), (901, "", "en")], "doc_id long, text string, lang string").selectExpr("*", "1 AS score", "'k' AS i")
    model = language_id.fit(docs, language_id.fold("doc_id", 4) != 2)
    assert model.languages == ["de", "en", "xx"]
    held = docs.where(language_id.fold("doc_id", 4) == 2)
    out = language_id.identify(held, model).join(held.select("doc_id", "lang", "text").where("text <> ''"), "doc_id")
    assert out.where("lang_pred <> lang AND lang <> 'xx'").count() == 0
    assert language_id.identify(docs, model).count() == docs.count() and language_id.identify(docs.limit(0), model).count() == 0
    assert language_id.keep_identified(docs, model).columns == docs.columns
    none = language_id.fit(docs.limit(0), language_id.fold("doc_id", 4) != 2)
    assert {r["lang_pred"] for r in language_id.identify(docs, none).collect()} == {"und"}
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i, _, _ in data] + [(0, 1), (1, None), (None, 1)], "doc_id long, toxic int")
    texts = docs.withColumn("text", F.when(F.col("doc_id") % 3 == 0, F.concat("text", F.lit(". you blockhead"))).otherwise(F.col("text")))
    scored = toxicity.score_toxicity(texts, toxicity.fit(texts, labels)).collect()
    assert len(scored) == docs.count()
    right = [(r["score"] >= 0.5) == (r["doc_id"] % 3 == 0) for r in scored if r["doc_id"] is not None and r["doc_id"] < 900]
    assert sum(right) >= 0.97 * len(right)
    for some in (labels.limit(0), labels.where("toxic = 1"), labels.where("toxic = 0")):
        assert all(0 <= r["score"] <= 1 for r in toxicity.score_toxicity(texts, toxicity.fit(texts, some)).collect())
    assert toxicity.score_toxicity(texts.limit(0), toxicity.fit(texts, labels.limit(0))).count() == 0
    long = " ".join(["tree"] * 30_000) + ". you blockhead"
    assert ("blockhead" in toxicity.sample_rows(spark.createDataFrame([(1, long)], "doc_id long, text string"), spark.createDataFrame([(1, 1)], "doc_id long, toxic int"))[0][0])


def test_folded_table_is_the_average():
    model = language_id.train([b"the cat and the dog " * 5, b"der hund und die katze " * 5] * 40, ["en", "de"] * 40)
    text = "The d\u00f6g 7 und".encode()
    data = np.frombuffer(language_id.plain(text), np.uint8)
    hashes = np.concatenate(language_id.subwords(data))
    assert np.allclose(model.logits([b"x", text, b""])[1], model.table[hashes].astype(float).mean(axis=0) + model.bias, atol=1e-6)


def test_pipeline_by_brute_force(spark, tmp_path):
    """run() on a small corpus against each stage done plainly in turn."""
    import corpus_pipeline
    from coalval.llm import common

    tokenizers = pytest.importorskip("tokenizers")
    rng = random.Random(9)
    words = {"en": [f"{a}the{b}" for a in "abcd" for b in "xyzw"], "de": [f"{a}\u00fcnd{b}" for a in "abcd" for b in "xyzw"]}
    data = [(i, " ".join(rng.choice(words[x]) for _ in range(60)), x) for i, x in enumerate(["en", "de"] * 60)]
    data += [(200 + i, data[i][1], data[i][2]) for i in range(5)]
    data += [(300 + i, data[i][1] + f" tail{i}", data[i][2]) for i in range(20, 26)] + [(400, None, "en"), (401, "123 !", None), (402, "", "de")]
    docs = spark.createDataFrame([(i, t, x, "s") for i, t, x in data], "doc_id long, text string, lang string, source string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    bench = [(1, " ".join(data[40][1].split()[5:25])), (2, "never there at all")]
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    model = language_id.fit(common.documents(spark, str(tmp_path)), language_id.fold("doc_id", 4) != 2)
    _, _, rejected = model.predict([(t or "").encode() for _, t, _ in data])
    left = [(i, t) for (i, t, _), r in zip(data, rejected, strict=True) if not r]
    left = [(i, t) for i, t in left if i == max(j for j, s in left if s == t)]
    sets = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, t in left}
    left = [(i, t) for i, t in left if not any(j < i and 100 * len(sets[i] & s) >= 80 * len(sets[i] | s) for j, s in sets.items())]
    grams = {tuple(t.split()[k : k + 13]) for _, t in bench for k in range(max(1, len(t.split()) - 12))}

    def hit(t):
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t.lower())
        places = {k + d for g in grams for k in range(len(w)) if tuple(w[k : k + len(g)]) == g for d in range(len(g))}
        return bool(places) and 20 * len(places) >= len(w)

    left = {i: t for i, t in left if not hit(t)}
    assert 40 not in left and 200 in left and 0 not in left and 320 not in left and 20 in left
    t = tokenizers.Tokenizer.from_file(bpe.public_vocabulary())
    out = {r["doc_id"]: (r["n_tokens"], r["ids_sha256"]) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    want = {}
    for i, text in left.items():
        ids = t.encode(text, add_special_tokens=False).ids
        want[i] = (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
    assert out == want
    kept = spark.read.parquet(str(tmp_path / "documents.parquet"))
    for _, stage in corpus_pipeline.STAGES[:-1]:
        kept = stage(spark, kept, str(tmp_path))
        assert kept.columns == docs.columns


def test_warc_and_chat(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a/", "<html><title>T</title><p>x &amp; y</p><a href=\"/b\">l</a></html>"), (2, None, None)], "page_id long, url string, html string")
    out = warc.derivatives(warc.responses(pages)).collect()
    assert len(out) == 4 and {r["type"] for r in out} == {"metadata", "conversion"}
    own = next(r for r in out if r["type"] == "conversion" and r["target_uri"])
    assert own["block"] == "T\nx & y\nl" and own["refers_to"].startswith("<urn:uuid:")
    record = warc.serialised(warc.derivatives(warc.responses(pages))).collect()
    (tmp_path / "x.warc").write_bytes("".join(r["record"] for r in record).encode())
    assert {r["record_id"]: r["block"] for r in warc.read_warc(spark, str(tmp_path)).collect()} == {r["record_id"]: r["block"] for r in out}
    turns = spark.createDataFrame([(1, 0, "ann", "hi"), (1, 1, "bob", "yo"), (1, 2, "system", "s"), (1, None, None, None)], "conv_id long, turn long, role string, text string")
    views = {r["perspective"]: r for r in chat.rotate(turns).collect()}
    assert set(views) == {"ann", "bob", "unknown"}
    m = views["ann"]["mask"]
    assert [views["ann"]["text"][x["start"] : x["stop"]] for x in m] == ["hi"] and "<|user name=bob|>" in views["ann"]["text"]


def test_chat_long(spark):
    """Over 64 turns, and over 256 rows in one segment: contiguous runs, each turn taught once, earlier turns before."""
    rng = random.Random(3)
    data = [(1, t, "ann" if t % 2 else "bob", f"a{t}") for t in range(150)]
    data += [(2, None if rng.random() < 0.3 else rng.randrange(5), rng.choice(["ann", "bob", "system", None]), rng.choice([None, "", f"b{k % 300}"])) for k in range(700)]
    data += [(3, 0, "ann", "same")] * 300 + [(4, 1, "ann", "x <|end|>"), (4, 70, "b<|b", "y"), (5, 0, "system", "z"), (None, 0, "ann", "q")]
    turns = spark.createDataFrame(data, "conv_id long, turn long, role string, text string").repartition(3)
    want = {}
    for conv in (1, 2, 3, 4, 5):
        own = sorted((-1 if t is None else t, (r or "unknown").replace("<|", "< |"), (x or "").replace("<|", "< |")) for c, t, r, x in data if c == conv)
        for who in {r for _, r, _ in own} - {"system"}:
            for part in range(-(-len(own) // chat.PART)):
                start, stop = part * chat.PART, min(len(own), (part + 1) * chat.PART)
                text, mask = "", []
                for k in range(max(0, start - chat.CONTEXT), stop):
                    _, r, x = own[k]
                    text += "<|assistant|>\n" if r == who else "<|system|>\n" if r == "system" else f"<|user name={r}|>\n"
                    if r == who and k >= start:
                        mask.append((len(text), len(text) + len(x)))
                    text += x + "\n<|end|>\n"
                want[conv, who, part] = (stop - start, text, mask)
    out = {(r["conv_id"], r["perspective"], r["part"]): (r["n_turns"], r["text"], [tuple(m) for m in r["mask"]]) for r in chat.rotate(turns).collect()}
    assert out == want
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    con.register("conversations", turns.toPandas().astype({"conv_id": "Int64", "turn": "Int64"}))
    sql = {(c, w, p): (n, t, m) for c, w, p, n, t, m in con.execute(chat.OP6_SQL).fetchall()}
    assert sql == {k: (n, t, ",".join(f"{a}-{b}" for a, b in m)) for k, (n, t, m) in want.items()}
    assert chat.rotate(turns.limit(0)).count() == 0


def test_warc_long_and_empty(spark, tmp_path):
    import gzip

    pages = [(1, "u", "<" * 300_000), (2, "u", "<!--" * 100_000), (3, None, "<script>" * 50_000 + "x"), (4, "u", "<title>" * 50_000), (5, "u", 'href="' * 50_000), (5, "u", "<p>a</p><!-- b --><style>c</style>d &lt;e")]
    docs = spark.createDataFrame(pages, "page_id long, url string, html string")
    out = warc.derivatives(warc.responses(docs))
    text = sorted((r["source_digest"], r["block"]) for r in out.where("type = 'conversion'").collect())
    assert "a\nd <e" in [b for _, b in text] and len(text) == 6
    meta = [r["block"] for r in out.where("type = 'metadata'").collect()]
    assert all("source-header: HTTP/1.1 200 OK" in b and "source-header: Content-Length: " in b for b in meta)
    small = warc.derivatives(warc.responses(docs.where("page_id = 5")))
    data = "".join(r["record"] for r in warc.serialised(small).collect()).encode()
    (tmp_path / "x.warc.gz").write_bytes(gzip.compress(data))
    (tmp_path / "y.warc").write_bytes(data + b"WARC/1.1\r\nContent-Length: many\r\n\r\n")
    back = warc.read_warc(spark, str(tmp_path)).collect()
    assert len(back) == 8 and {(r["record_id"], r["source_digest"], r["block"]) for r in back} == {(r["record_id"], r["source_digest"], r["block"]) for r in small.collect()}
    assert all("Content-Type: text/html; charset=utf-8" in r["source_headers"] for r in back)
    assert warc.derivatives(warc.responses(docs.limit(0))).count() == 0


def test_factors_within_runs():
    rng = np.random.default_rng(4)
    for letters in (1, 2, 3):
        size = rng.integers(1, 40, 12)
        data = np.concatenate([np.append(rng.integers(0, letters, n), 256) for n in size])
        stop = np.repeat(np.cumsum(size + 1) - 1, size + 1)
        for depth in (1, 4, 9):
            long, where = suffix_dedup.previous_factors(data, depth)
            for i in range(len(data)):
                best = 0
                for j in range(i):
                    k = 0
                    while k < depth and i + k < stop[i] and j + k < stop[j] and data[i + k] == data[j + k]:
                        k += 1
                    best = max(best, k)
                assert best == long[i] and (best == 0 or (data[where[i] : where[i] + best] == data[i : i + best]).all())


def test_previous_smaller():
    rng = np.random.default_rng(7)
    n = 400
    for order in (np.arange(n), np.arange(n)[::-1], np.append(np.append(1, np.arange(2, n)[::-1]), 0), rng.permutation(n)):
        want = [max((j for j in range(i) if order[j] < order[i]), default=-1) for i in range(n)]
        assert suffix_dedup.previous_smaller(order).tolist() == want


def test_exact_dedup_null_and_repeated_ids(spark, tmp_path):
    data = [(1, "a"), (1, "a"), (2, "a"), (2, "a"), (2, "b"), (1, "c"), (None, "a"), (None, "a"), (3, "d"), (3, "d")]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    out = exact_dedup.op1_exact_dedup(spark, str(tmp_path)).collect()
    sha = {hashlib.sha256(t.encode()).hexdigest(): t for t in "abcd"}
    rows_out = sorted(((r["doc_id"] or 0, sha[r["text_sha256"]], r["keep_id"] or 0, r["group_size"], r["kept"]) for r in out))
    assert rows_out == [(0, "a", 0, 1, True)] * 2 + [(1, "a", 2, 4, False)] * 2 + [(1, "c", 1, 1, True), (2, "a", 2, 4, False), (2, "a", 2, 4, True), (2, "b", 2, 1, True), (3, "d", 3, 2, False), (3, "d", 3, 2, True)]
    assert exact_dedup.exact_dedup(docs).count() == len(data)
    left = sorted((r["doc_id"] or 0, r["text"]) for r in exact_dedup.drop_copies(docs).collect())
    assert left == [(0, "a"), (0, "a"), (1, "c"), (2, "a"), (2, "b"), (3, "d")]
    clash = docs.selectExpr("doc_id", "'k' AS kept", "text", "7 AS keep_id")
    assert exact_dedup.drop_copies(clash).columns == clash.columns and {(r["kept"], r["keep_id"]) for r in exact_dedup.drop_copies(clash).collect()} == {("k", 7)}


def test_toxicity_kernel_leaves_out_steps_that_add_nothing():
    from coalval.llm.toxicity import grows, self_kernel, subsequence_kernel

    assert sum(len(grows(x, 7, 3)) for x in range(7)) == 10  # not 14
    words = ["", "a", "ab", "aba", "abcab", "bacbacb"]

    def own(a, b, n):
        pick = lambda w: [(c, [w[i] for i in c]) for c in itertools.combinations(range(len(w)), n)]
        return sum(0.6 ** (i[-1] - i[0] + 1 + j[-1] - j[0] + 1) for i, x in pick(a) for j, y in pick(b) if x == y)

    for n in (1, 2, 3, 4):
        want = [[own(a, b, n) for b in words] for a in words]
        assert subsequence_kernel(words, words, n).tolist() == [pytest.approx(r, rel=1e-5) for r in want]
        assert self_kernel(words, n).tolist() == pytest.approx([want[i][i] for i in range(6)])


def test_toxicity_kernel_lists_short_subsequences_and_keeps_words_in_use(monkeypatch):
    rng = random.Random(7)
    left = ["".join(rng.choice("abcdé") for _ in range(n)) for n in (0, 1, 2, 3, 5, 5, 8, 12, 24)] + ["zzzz", "\U0001f600abca", "aa\ud800bc"]
    right = ["abc", "", "ab", "dédédé", "acbdbacab", "\ud800bcab"]
    for n in (1, 2, 3, 4):
        want = toxicity.counted([w for w in left if len(w) >= n], right, n, 0.6)
        got_ = toxicity.subsequence_kernel(left, right, n)
        assert np.abs(got_[[len(w) >= n for w in left]] - want).max() < 1e-4 and not got_[[len(w) < n for w in left]].any()
    with monkeypatch.context() as m:
        m.setattr(toxicity, "counted", None)  # none of these is left to the dynamic programme
        assert toxicity.subsequence_kernel(left, right).shape == (12, 6)
    wide = "".join(chr(i) for i in range(0x4E00, 0x4E00 + 150))  # too many letters, and a word of too many places
    assert toxicity.subsequence_kernel([wide[:4], wide * 2], [wide[:3], wide[3:]])[0, 0] == pytest.approx(0.6**6)
    assert toxicity.subsequence_kernel(["abc" + "x" * 97], ["abc"])[0, 0] == pytest.approx(0.6**6)
    # words in use outlast a full generation: they are not formed anew
    monkeypatch.setattr(toxicity, "KEPT_UNITS", 2)
    model = toxicity.ToxicModel(["loser"], toxicity.self_kernel(["loser"]), np.ones(1), 0.0, 1.0, 0.0)
    model.seen.clear()
    formed = []
    features = model.features
    monkeypatch.setattr(model, "features", lambda words: formed.extend(words) or features(words))
    for text in ("a loser and others", "a loser again", "this loser too", "some loser now"):
        assert model.decisions([text])[0] >= 1
    assert sorted(formed).count("loser") == 1 and len(model.seen) + len(model.aged) < 10
