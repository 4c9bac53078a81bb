import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

_tokenizer_assets = pytest.importorskip("boxdraw._tokenizer_assets")

from boxdraw.llm import bytebpe, fingerprints, langid, packing, paragraphs, sanitise, setjoin, warc  # noqa: E402
from boxdraw.llm.neardup import components  # noqa: E402

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
ODD = ["", None, "a", "one two three", "\n\n \t", "x" * 5000, "é’中\U0001f600 don't 12 \x85\x1c", "same text of some seven words here", "same text of some seven words here"]


def prose(seed, n=120):
    rng = random.Random(seed)
    return " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randrange(2, 8))) for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, None if i % 2 else "en", "s", 0) for i, t in enumerate(ODD)] + [(None, "no id", None, None, None)], DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def write(spark, tmp_path, **tables):
    for name, df in tables.items():
        df.write.parquet(f"{tmp_path}/{name}.parquet")
    return str(tmp_path)


def brute_winnow(text, k=fingerprints.K, w=fingerprints.W):
    import xxhash

    hashes = [(xxhash.xxh64_intdigest(text[i : i + k].encode(), seed=42) & (2**63 - 1)) >> 16 for i in range(max(len(text) - k + 1, 1))] if text else []
    kept = []
    for j in range(max(len(hashes) - w + 1, 1) if hashes else 0):
        window = hashes[j : j + w]
        at = j + max(i for i, h in enumerate(window) if h == min(window))
        if at not in kept:
            kept.append(at)
    return [(hashes[i], i) for i in kept]


@pytest.mark.parametrize("chunk", [64, fingerprints.CHUNK])
def test_winnow_equals_brute_force(spark, monkeypatch, chunk):
    monkeypatch.setattr(fingerprints, "CHUNK", chunk)
    rng = random.Random(1)
    texts = ["".join(rng.choice("ab é中\U0001f600") for _ in range(n)) for n in (0, 1, 15, 16, 17, 30, 31, 32, 63, 64, 65, 79, 80, 95, 128, 129, 300)]
    texts += [prose(1), "a" * 200, "abab" * 60, None]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r["doc_id"]: r["f"] for r in fingerprints.fingerprints(rows).select("doc_id", fingerprints.as_string(F.col("kept")).alias("f")).collect()}
    for i, t in enumerate(texts):
        assert got[i] == ",".join(f"{h:X}@{p}" for h, p in brute_winnow(t or ""))
    rows = [(t or "", c, u) for i, t in enumerate(texts) for c in {len(t or "") // 2, len(t or "") - len(t or "") // 4} for u in ("", (texts[i * 7 % 20] or "")[:40])]
    spliced = spark.createDataFrame(rows, "text string, cut int, tail string").withColumn("kept", fingerprints.winnow(F.col("text")))
    for r in spliced.withColumn("e", fingerprints.winnow_spliced(F.col("kept"), F.col("text"), F.col("cut"), F.col("tail"))).collect():
        assert [(x["hash"], x["pos"]) for x in r["e"]] == brute_winnow(r["text"][: r["cut"]] + r["tail"])


def test_winnow_finds_shared_runs_anywhere(spark):
    run = prose(4, 10)[: fingerprints.K + fingerprints.W - 1].replace(" ", "")
    run += "中" * (fingerprints.K + fingerprints.W - 1 - len(run))
    rows = spark.createDataFrame([(i, "文" * (i * 3 + i % 2) + run + "字" * i) for i in range(20)], "doc_id bigint, text string")
    sets = [{x["hash"] for x in r["kept"]} for r in fingerprints.fingerprints(rows).collect()]
    assert all(a & b for a in sets for b in sets)


def test_op1_edits_and_neighbours(spark, tmp_path):
    texts = [prose(i, 5 * i + 1) for i in range(30)] + ["", None, "ab"]
    docs = spark.createDataFrame([(7 * i, t) for i, t in enumerate(texts)], "doc_id bigint, text string").repartition(5)
    got = {r["doc_id"]: r for r in fingerprints.op1_winnow(spark, write(spark, tmp_path, documents=docs)).collect()}
    texts = [t or "" for t in texts]
    for i, t in enumerate(texts):
        cut = len(t) // 4
        edited = t[: len(t) - cut] + texts[(i + 1) % len(texts)][:cut]
        assert got[7 * i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        a, b = ({h for h, _ in brute_winnow(x)} for x in (t, edited))
        assert got[7 * i]["near_edited"] == pytest.approx(len(a & b) / len(a | b) if a | b else 1.0)


def test_op1_empty_and_odd(spark, tmp_path, empty, odd):
    assert fingerprints.op1_winnow(spark, write(spark, tmp_path / "e", documents=empty)).count() == 0
    assert fingerprints.op1_winnow(spark, write(spark, tmp_path / "o", documents=odd)).count() == len(ODD) + 1


def test_base_spans_equal_plain_patterns():
    def plain(t):
        out = []
        for k, p in enumerate((r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]")):
            for m in re.finditer(p, t):
                d = re.sub("[^0-9]", "", m[0])
                if not (k == 1 and any(int(x) > 255 for x in m[0].split(".")) or k == 2 and not (14 <= len(d) <= 19 and sanitise.luhn(d)) or k == 3 and not 10 <= len(d) <= 15):
                    out.append((m.start(), k, m.end()))
        return sorted(out)

    rng = random.Random(3)
    for alphabet in ("a@.1+ -(9_é\n", "12345.. -", "4111 -"):
        for _ in range(5000):
            t = "".join(rng.choice(alphabet) for _ in range(rng.randrange(50)))
            assert sanitise.base_spans(t) == plain(t)


def test_sanitise_removes_what_discloses(spark, odd, empty):
    rows = [(i, prose(i, 30) + " Common ", "en", "s", 1) for i in range(40)]
    rows += [(100 + i, f"write to Zebulon at zeb@example.org or +1 (555) 010-9999 on a Quarterly{i} day Common", "en", "s", 1) for i in range(2)]
    rows += [(200, 'my password is hunter2secret and token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" no token here', "en", "s", 1)]
    out = {r["doc_id"]: r for r in sanitise.sanitise(spark.createDataFrame(rows, DOCS)).collect()}
    text = out[100]["text"]
    assert "zeb@" not in text and "[EMAIL]" in text and "[PHONE]" in text and "Zebulon" not in text and "Common" in text
    assert "Quarterly0" in text  # it stands with the entity in one document alone
    assert out[200]["text"] == 'my password is [SECRET] and token = "[SECRET]" no token here'
    assert out[100]["n_chars"] == len(text)
    assert all(out[i]["text"] == rows[i][1] for i in range(40))
    assert sanitise.sanitise(odd).count() == odd.count() and sanitise.sanitise(empty).count() == 0


def test_sanitise_cuts_far_and_repeated_terms(spark):
    rows = [(i, prose(i, 30) + " Common ", "en", "s", 1) for i in range(40)]
    rows += [(100 + i, "Zebulon wrote. " + prose(50 + i, 60) + " Common Zebulon at zeb@example.org " + prose(60 + i, 60) + " Quillon", "en", "s", 1) for i in range(3)]
    rows += [(110, "only Quimby " + prose(52, 30) + " and Common", "en", "s", 1)]
    out = {r["doc_id"]: r["text"] for r in sanitise.sanitise(spark.createDataFrame(rows, DOCS)).collect()}
    assert all("Zebulon" not in out[100 + i] and "Quillon" not in out[100 + i] and out[100 + i].count("Common") == 1 for i in range(3))
    assert out[110] == rows[-1][1] and all(out[i] == rows[i][1] for i in range(40))
    text = "Anna a@b.co,c@d.co Bob x91"
    assert [text[a:b] for _, a, b in sanitise.outside_terms(text, sanitise.base_spans(text))] == ["Anna", "Bob", "x91"]


def test_sanitise_weighs_words_of_any_case(spark):
    rows = [(i, f"plain day {i}", "en", "s", 1) for i in range(40)]
    rows += [(100 + i, f"the zookeeper of ox on a plain day{i} wrote from z@example.org", "en", "s", 1) for i in range(3)] + [(110, "the of on a wrote from", "en", "s", 1)] * 9
    out = {r["doc_id"]: r["text"] for r in sanitise.sanitise(spark.createDataFrame(rows, DOCS)).collect()}
    assert all("zookeeper" not in out[100 + i] and " ox " not in out[100 + i] and "plain" in out[100 + i] and "the " in out[100 + i] for i in range(3))
    assert out[110] == rows[-1][1] and sanitise._class("ox") == "[WORD]" and sanitise._class("Ox") == "[NAME]"


def test_sanitise_stores_no_texts(spark, tmp_path, monkeypatch):
    from boxdraw.plans import storage

    rng, words = random.Random(8), [f"w{i}" for i in range(500)]
    texts = [" ".join(rng.choices(words, k=1500)) + (f" mail m{i}@example.org now" if i % 10 == 0 else "") for i in range(80)] + [None, ""]
    columns = "doc_id bigint, text string, _row int, d_text string, spans string, n_chars int"
    rows = [(None if i % 7 == 0 else i // 2, t, i, "x", "y", -1) for i, t in enumerate(texts)]
    spark.createDataFrame(rows, columns).repartition(3).write.parquet(f"{tmp_path}/docs")
    docs, found = spark.read.parquet(f"{tmp_path}/docs"), []
    monkeypatch.setattr(storage, "shared_dir", lambda _: f"file://{tmp_path}/shared")
    for name, plain in (("written", sanitise.written), ("settled", getattr(sanitise, "settled", None))):
        monkeypatch.setattr(sanitise, name, lambda *a, f=plain: (out := f(*a), found.append(storage.stored_bytes(out)))[0], raising=False)
    out = sanitise.sanitise(docs)
    assert out.schema == docs.schema
    clean = lambda t: t and re.sub(r"m\d+@example.org", "[EMAIL]", t)
    want = [(i, clean(t), *rest, n if t is None else len(clean(t))) for i, t, *rest, n in rows]
    assert sorted(map(tuple, out.collect()), key=str) == sorted(want, key=str)
    held = [sum(p.stat().st_size for p in (tmp_path / x).rglob("*.parquet")) for x in ("docs", "shared")]
    assert max(found) < held[0] / 2 and held[1] < held[0] / 10


def test_disclosure_equals_brute_force(spark):
    from math import log

    rng = random.Random(12)
    names, mails = [f"Name{chr(97 + i)}" for i in range(12)], [f"m{i}@x.org" for i in range(6)]
    texts = [" ".join(rng.sample(names, rng.randrange(4)) + (rng.sample(mails, rng.randrange(1, 3)) if rng.random() < 0.4 else [])) for _ in range(200)]
    for i in range(3):
        texts += [f"Only{chr(97 + i)} m{i}@x.org"] * (i + 1)
    texts += ["Halfa m3@x.org"] * 3 + ["Halfa alone"]
    docs = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in enumerate(texts)], DOCS).coalesce(1)
    n, want = len(texts), set()
    held = [({w.lower() for w in t.split() if "@" not in w}, {w for w in t.split() if "@" in w}) for t in texts]
    for d, (terms, entities) in enumerate(held):
        for t in terms:
            for e in entities:
                both, nt, ne = (sum(f(x) for x in held) for f in (lambda x: t in x[0] and e in x[1], lambda x: t in x[0], lambda x: e in x[1]))
                share = log(n * both / (nt * ne)) / log(n / ne)
                if both >= 2 and share >= 0.5 - 1e-9:
                    want.add((d, t, share >= 1 - 1e-9))
    want = {(d, t, r) for d, t, r in want if r or (d, t, True) not in want}
    scanned = sanitise.scan(docs)
    ids = {sanitise._hash(t.lower()): t.lower() for t in [*names, "Onlya", "Onlyb", "Onlyc", "Halfa"]}
    got = {(r["row"], ids[r["term"]], r["removed"]) for r in sanitise.disclosing(scanned, 0.5).collect()}
    assert got == want and any(r for *_, r in got) and not all(r for *_, r in got)


def test_sanitise_is_linear():
    import time

    def seconds(n):
        text = "Anna a@b.co x91 " * n
        start = time.process_time()
        spans = sanitise.base_spans(text)
        spans = sorted(spans + sanitise.secret_spans(text, spans))
        assert len(spans) == n and len(sanitise.outside_terms(text, spans)) == 2 * n
        return time.process_time() - start

    seconds(1000)
    assert seconds(100_000) < 40 * max(seconds(10_000), 0.01)


def test_bpe_equals_tiktoken(spark, odd, tmp_path):
    import tiktoken

    bpe = bytebpe.ByteBPE(_tokenizer_assets.path(bytebpe.RANKS))
    plain = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.rank, special_tokens={})
    rng = random.Random(1)
    texts = ["".join(rng.choice("ab '’sStTrReEvVlLmd12²  \n\t\r.,!é中\U0001f600\x85\x1c\0") for _ in range(rng.randrange(60))) for _ in range(2000)] + ["a" * 3000, " " * 300, ""]
    for t, ids in zip(texts, bpe.encode(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == plain.encode_ordinary(t)
        assert bpe.decode(ids) == t.encode()
        assert len(bpe.offsets(ids)) == len(ids) // 4
    got = {r["doc_id"]: r for r in bytebpe.op5_byte_bpe(spark, write(spark, tmp_path, documents=odd)).collect()}
    assert got[6]["decoded_sha256"] == hashlib.sha256(ODD[6].encode()).hexdigest() and got[1]["n_tokens"] == 0


def brute_links(texts):
    sets = []
    for t in texts:
        w = re.findall("[^\x20\x09-\x0d]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if w else set())
    root = list(range(len(texts)))
    for i in range(len(sets)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                a, b = root[i], root[j]
                root = [min(a, b) if r in (a, b) else r for r in root]
    return [len(s) for s in sets], root


def test_set_join_equals_brute_force(spark):
    rng = random.Random(9)
    texts = list(ODD[:-1]) + [ODD[-1]]
    for size in (4, 5, 6, 7, 8, 9, 10, 12, 16, 40, 90):
        base = prose(size, size).split()
        for _ in range(14):
            words = list(base)
            for _ in range(rng.randrange(3)):
                words[rng.randrange(len(words))] = rng.choice(("zz", "yy", "Zz"))
            if rng.random() < 0.4:
                words += ["tail"] * rng.randrange(3)
            texts.append(" ".join(words))
    docs = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in enumerate(texts)], DOCS)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in setjoin.join(docs).collect()}
    sizes, root = brute_links(texts)
    assert got == {i: (sizes[i], root[i]) for i in range(len(texts))}


def test_set_join_of_nothing(spark, empty):
    assert setjoin.join(empty).count() == 0


def test_light_subsets_reach_every_light_link():
    for b in range(1, 13):
        for s in range(1, b + 1):
            for t in range(s, b + 1):
                if 4 * s >= 3 * t:
                    assert (t, setjoin.need(s, t)) in setjoin.subset_sizes(s, b) and (s, setjoin.need(s, t)) in setjoin.subset_sizes(t, b)


def test_components(spark):
    rng = random.Random(4)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)] + [(300 + i, 301 + i) for i in range(40)]
    root = {x: x for e in edges for x in e}
    for a, b in edges:
        x, y = root[a], root[b]
        root = {k: min(x, y) if v in (x, y) else v for k, v in root.items()}
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {k: v for k, v in root.items() if any(k in e and e[0] != e[1] for e in edges)}


def test_languages(spark, odd, tmp_path):
    words = {"aa": "the of and house tree water light stone".split(), "bb": "le la maison arbre eau lumière pierre été".split()}
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choices(words[lang], k=20)), lang, "s", 1) for i, lang in enumerate(["aa", "bb"] * 60)]
    docs = spark.createDataFrame(rows, DOCS).unionByName(odd.withColumn("doc_id", F.col("doc_id") + 1000))
    got = langid.op7_langid(spark, write(spark, tmp_path, documents=docs))
    rows = {r["doc_id"]: r for r in got.collect()}
    held = [r for i, r in rows.items() if i is not None and i < 120 and r["held_out"]]
    assert held and all(r["lang_pred"] == ("aa" if r["doc_id"] % 2 == 0 else "bb") for r in held)
    assert rows[1000]["lang_pred"] == rows[1001]["lang_pred"] == rows[1004]["lang_pred"] == "und"


def test_pipeline_rejects_unlearnt_languages(spark):
    import corpus_pipeline

    words = {"aa": "the of and house tree water light stone".split(), "bb": "le la maison arbre eau lumière pierre été".split()}
    rng = random.Random(6)
    rows = [(i, " ".join(rng.choices(words[lang], k=20)), lang, "s", 1) for i, lang in enumerate(["aa", "bb"] * 60)]
    finnish = "Tämä on pitkä suomenkielinen teksti, jonka tarkoituksena on osoittaa, että opettamaton kieli hylätään myös silloin. " * 3
    noise = " ".join("".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randrange(3, 9))) for _ in range(50))
    rows += [(200, finnish, None, "s", 1), (201, noise, None, "s", 1), (202, "123 456", None, "s", 1), (203, "water", None, "s", 1), (204, "la maison", None, "s", 1)]
    kept = {r["doc_id"] for r in corpus_pipeline.language(spark, spark.createDataFrame(rows, DOCS), "").collect()}
    assert kept == {*range(120), 203, 204}


def test_languages_of_odd_rows(spark, odd, empty):
    words = {"aa": {"the": 5, "of": 3}, "bb": {"le": 5, "la": 3}}
    model = langid.train(words, _tokenizer_assets.path(langid.VOCABULARY))
    rows = odd.withColumns({"score": F.lit("own"), "lang_pred": F.lit(1), "_x": F.lit(2)})
    got = langid.predict(rows, model).collect()
    assert len(got) == len(ODD) + 1 and {r["lang_pred"] for r in got} <= {"aa", "bb", "und"} and all(0 <= r["score"] <= 1 and r["_x"] == 2 for r in got)
    assert langid.predict(empty, model).count() == 0 and langid.learnt(empty, _tokenizer_assets.path(langid.VOCABULARY)).languages == []
    same = spark.createDataFrame([(7, f"text {i % 900}", "aa", "s", 0) for i in range(3000)], DOCS)
    assert langid.sample(same).count() == langid.SAMPLE
    assert langid.words_by_language(langid.sample(same))["aa"]["text"] == langid.SAMPLE


def test_every_labelled_language_is_learnt(spark):
    word = lambda k: chr(97 + k // 10) * 3 + chr(107 + k % 10) * 3
    rows = [(i, " ".join([word(i % 70)] * 30), f"l{i % 70:02}", "s", 1) for i in range(139)]
    model = langid.learnt(spark.createDataFrame(rows, DOCS), _tokenizer_assets.path(langid.VOCABULARY))
    assert len(model.languages) == 70
    assert [x for x, _ in model.score([" ".join([word(k)] * 30) for k in range(70)])] == [f"l{k:02}" for k in range(70)]


def test_languages_learn_from_all_texts_and_words(spark):
    rows = [(i, f"common w{i} {'ab' * (30 + i % 5)}", "aa", "s", 1) for i in range(1000)] + [(5000, "le la", "bb", "s", 1)]
    path = _tokenizer_assets.path(langid.VOCABULARY)
    docs = spark.createDataFrame(rows, DOCS).repartition(3)
    counts = {(r["lang"], r["word"]): r["n"] for r in langid.word_counts(docs).collect()}
    assert counts["aa", "common"] == 1000 and all(counts["aa", f"w{i}"] == 1 for i in range(1000)) and counts["aa", "ab" * 34] == 200
    words = {lang: {w: n for (x, w), n in counts.items() if x == lang and w} for lang in ("aa", "bb")}
    model, want = langid.learnt(docs, path), langid.train(words, path)
    assert model.languages == want.languages and np.allclose(model.probs, want.probs, rtol=1e-3, atol=1e-12)
    few = spark.createDataFrame([r for r in rows if r[0] < langid.SAMPLE], DOCS)
    assert not np.allclose(langid.learnt(few, path).probs[:, 0], want.probs[:, 0], rtol=1e-3, atol=1e-12)
    held = [i * i * 0.001 + (i % 3 == 0) for i in range(30_000)] + [5.0] * 20_000
    assert langid._quantile(spark.createDataFrame([(x,) for x in held], "m double"), "m", len(held), 0.05) == pytest.approx(np.quantile(held, 0.05))


def test_forward_sums_all_segmentations():
    pieces = {"a": 0, "b": 1, "ab": 2, "ba": 3, "aba": 4}
    probs = np.array([[0.1, 0.3], [0.2, 0.1], [0.3, 0.2], [0.05, 0.3], [0.35, 0.1]])
    model = langid.Model(pieces, ["x", "y"], probs)

    def brute(word):
        if not word:
            return np.ones(2)
        return sum((probs[pieces[word[:j]]] * brute(word[j:]) for j in range(1, len(word) + 1) if word[:j] in pieces), np.zeros(2))

    for w in ("ab", "aba", "ababa", "bbaab"):
        assert np.exp(model.forward([w]))[0] == pytest.approx(brute(w))


def test_word_tokens_equal_tokenizer():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path(packing.VOCABULARY)
    plain, own = Tokenizer.from_file(path), packing.WordTokens(path)
    plain.encode_special_tokens = True
    rng = random.Random(1)
    texts = ["".join(rng.choice("ab '’sStT12²  \n\t\r　.,!?é́中\U0001f600\x85\x1c\0ΣÉİ") for _ in range(rng.randrange(60))) for _ in range(2000)] + ["", "<|endoftext|> x"]
    for t, ids in zip(texts, own.encode(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == plain.encode(t, add_special_tokens=False).ids


def test_packing_keeps_every_id_once(spark, odd, empty):
    import zlib

    docs = odd.where("doc_id is not null").unionByName(spark.createDataFrame([(50 + i, prose(i, 50 * i), "en", "s", 0) for i in range(40)], DOCS)).repartition(6)
    path = _tokenizer_assets.path(packing.VOCABULARY)
    own = packing.WordTokens(path)
    ids = {r["doc_id"]: own.encode([r["text"] or ""])[0] + np.array([1], "<u4").tobytes() for r in docs.collect()}
    rows = packing.pack(docs, path).collect()
    for d, data in ids.items():
        pieces = sorted((r["start"], r["length"], r["ids_crc32"]) for r in rows if r["doc_id"] == d)
        at = 0
        for start, n, crc in pieces:
            assert start == at and crc == zlib.crc32(data[4 * start : 4 * (start + n)])
            at += n
        assert at == len(data) // 4
    for s in {r["sequence_id"] for r in rows}:
        own_rows = sorted((r["offset"], r["length"]) for r in rows if r["sequence_id"] == s)
        size = sum(n for _, n in own_rows)
        assert [o for o, _ in own_rows] == np.cumsum([0, *(n for _, n in own_rows[:-1])]).tolist() and size <= 2048
        assert size & (size - 1) == 0  # full, or a power of two: nothing is padded
    assert packing.pack(empty, path).count() == 0


def test_passages_across_documents(spark, empty, odd):
    passage = prose(99, 60)
    rows = [(i, prose(i, 80) + (" " + passage if i in (3, 7) else "") + " " + prose(1000 + i, 40), "en", "s", 0) for i in range(12)]
    docs = spark.createDataFrame(rows, DOCS)
    found = paragraphs.passages(docs).collect()
    assert [(r["doc_id"], r["kept_in"]) for r in found] == [(7, [3])]
    text = rows[7][1]
    hit = text[found[0]["start"] : found[0]["stop"]]
    assert hit in passage and len(hit.split()) >= 60 - 2 * paragraphs.SPAN
    out = {r["doc_id"]: r["text"] for r in paragraphs.without_passages(docs).collect()}
    assert hit not in out[7] and out[7] == text.replace(hit, "") and all(out[i] == rows[i][1] for i in range(12) if i != 7)
    assert paragraphs.without_passages(odd).count() == odd.count() and paragraphs.passages(empty).count() == 0


def test_passages_with_changed_words(spark):
    rng = random.Random(8)
    rows, near = [], set()
    for i, (size, changes) in enumerate([(60, 1)] * 10 + [(55, 1)] * 10 + [(80, 2)] * 10 + [(100, 2)] * 10):
        words = [f"p{i}w{j}" for j in range(size)]
        other = list(words)
        for j in rng.sample(range(5, size - 5), changes):
            other[j] = "çhanged"
        for d, passage in ((2 * i, words), (2 * i + 1, other)):
            rows.append((d, " ".join([*(f"h{d}x{j}" for j in range(40)), *passage, *(f"t{d}x{j}" for j in range(40))]), "en", "s", 0))
        near.add((2 * i + 1, 2 * i))
    found = paragraphs.passages(spark.createDataFrame(rows, DOCS)).collect()
    assert {(r["doc_id"], k) for r in found for k in r["kept_in"]} == near
    for r in found:
        hit = rows[r["doc_id"]][1][r["start"] : r["stop"]].split()
        assert len(hit) == r["n_words"] and all(w.startswith(("p", "ç")) for w in hit)
    far = [(0, " ".join(f"w{j}" for j in range(60)), "en", "s", 0), (1, " ".join("x" if j in (20, 40) else f"w{j}" for j in range(60)), "en", "s", 0)]
    assert all(r["n_words"] < 56 for r in paragraphs.passages(spark.createDataFrame(far, DOCS)).collect())


def test_pipeline_keeps_one_row_of_a_group(spark):
    import corpus_pipeline

    same, passage = prose(5, 40), prose(6, 60)
    ids = [7, 7, None, 9, 7]
    docs = spark.createDataFrame([(i, same, "en", "s", 0) for i in ids] + [(None, prose(7, 40), "en", "s", 0)] * 2 + [(None, "", "en", "s", 0)] * 2, DOCS)
    kept = [(r["doc_id"], r["text"]) for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()]
    assert sorted(kept, key=str) == sorted([(7, same), (None, prose(7, 40)), (None, ""), (None, "")], key=str)
    docs = spark.createDataFrame([(None, prose(20 + i, 40) + " " + passage, "en", "s", 0) for i in range(3)], DOCS)
    assert [passage in r["text"] for r in corpus_pipeline.repeated_passages(spark, docs, "").collect()].count(True) == 1


def test_row_keys_stay(spark, tmp_path):
    import corpus_pipeline

    docs = spark.createDataFrame([(i % 3, f"t{i}") for i in range(40)], "doc_id bigint, text string").repartition(5)
    docs.write.parquet(f"{tmp_path}/d")
    read = spark.read.parquet(f"{tmp_path}/d")
    for rows in (read, read.where("doc_id > 0"), docs, read.union(read), read.join(docs.select("doc_id"), "doc_id")):
        keyed = corpus_pipeline._keyed(rows)
        assert keyed.columns == [*rows.columns, "_row"] and keyed.select("_row").distinct().count() == rows.count()
    keyed = corpus_pipeline._keyed(read)
    assert sorted(keyed.collect()) == sorted(keyed.repartition(3).collect())


def test_warc_round_trip_and_faults(spark, tmp_path):
    rows = [(i, f"http://x/{i}", h) for i, h in enumerate(["<p>a</p>", None, "<p>a</p>", "", "é" * 50000, "<p>a</p>", "b\r\n\r\nc"])]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    folder = f"file://{tmp_path}/w"
    manifest = warc.write_archives(pages, folder)
    got = {r["page_id"]: r for r in warc.read_archives(manifest, folder).collect()}
    for i, _, h in rows:
        data = (h or "").encode()
        assert got[i]["payload_bytes"] == len(data) and got[i]["payload_digest"] == warc.digest(data)
        assert got[i]["refers_to"] == {2: 0, 5: 0, 3: 1}.get(i)
        assert (got[i]["payload"] is None) == (got[i]["record_type"] == "revisit")
    good = warc.record(1, "u", b"abc", warc.digest(b"abc"), None, False)
    assert warc.parse(good)[0] == 1
    for bad in (good[:-1], good.replace(b"abc", b"abd"), good.replace(b"WARC/1.1", b"WARC/9"), good.replace(b"WARC-Date", b"X-Date")):
        with pytest.raises(warc.BadArchive):
            warc.parse(bad)
