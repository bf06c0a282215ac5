"""Each operator's digest against brute force over a small table, whole."""

import base64
import hashlib
import re
import zlib
from collections import Counter

import duckdb
from lexdep import _tokenizer_assets
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from lexdep.llm import byte_bpe, language_id, license_scans, quality_rules, queries, simhash_dedup, source_mixing, syncmer_prints, toxicity, url_filters

WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def docs(spark, sf_dir):
    return {r["doc_id"]: r for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}


def rows(spark, sf_dir, name, key="doc_id"):
    return {r[key]: r for r in queries.QUERIES[name](spark, sf_dir).collect()}


@pytest.mark.parametrize("name", queries.ORACLE_SQL)
def test_sql_gives_the_same_rows(spark, sf_dir, name):
    found = queries.QUERIES[name](spark, sf_dir)
    con = duckdb.connect()
    for table in ("documents", "pages"):
        con.execute(f"create view {table} as select * from read_parquet('{sf_dir}/{table}.parquet')")
    told = con.execute(f"select {', '.join(found.columns)} from ({queries.ORACLE_SQL[name]})").fetchall()
    assert sorted(map(tuple, found.collect()), key=repr) == sorted(told, key=repr)


def test_op1_base_measures(spark, sf_dir, docs):
    found = rows(spark, sf_dir, "op1_quality_rules")
    assert found.keys() == docs.keys()
    for i, d in docs.items():
        words, r = WORD.findall(d["text"]), found[i]
        windows = [tuple(words[j : j + 5]) for j in range(len(words) - 4)]
        often = Counter(windows)
        repeated = {j + k for j, w in enumerate(windows) if often[w] > 1 for k in range(5)}
        lines = [x for x in d["text"].split("\n") if WORD.search(x)]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (
            len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", d["text"])), len(lines) - len(set(lines)), len(repeated),
        )
        assert r["base_failed"] == (len(words) < 10 or 100 * len(repeated) > 20 * len(words))
        assert not (r["base_failed"] and r["kept"])


def test_op1_separates_quality(spark, sf_dir):
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf_dir}/labels.parquet").collect()}
    found = rows(spark, sf_dir, "op1_quality_rules")
    good = [found[i]["kept"] for i, q in labels.items() if q == 1 and not found[i]["base_failed"]]
    bad = [found[i]["kept"] for i, q in labels.items() if q == 0]
    assert sum(good) >= 0.97 * len(good) and sum(bad) <= 0.2 * len(bad)


def test_op2_rules_and_scores(spark, sf_dir):
    found = rows(spark, sf_dir, "op2_url_filters", "page_id")
    urls = {r["page_id"]: r["url"] for r in spark.read.parquet(f"{sf_dir}/pages.parquet").collect()}
    rules = {r.name: r for r in url_filters.RULES}
    assert found.keys() == urls.keys()
    for i, url in urls.items():
        m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
        host, path = (m[1].lower(), m[2]) if m else ("", "")
        fit = [n for n, r in rules.items() if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
        best = max(fit, key=len, default=None)
        assert (found[i]["host"], found[i]["path"], found[i]["rule"]) == (host, path, best)
        assert found[i]["verdict"] == rules[best].verdict if best else found[i]["verdict"] in ("allow", "block")


def test_op2_table_is_the_interpolated_model(spark):
    import math

    texts = [("ab.c$", True), ("abab$", True), ("b.cc$", False), ("a$", False), ("cab$", False)]
    table = {r["gram"]: r["value"] for r in url_filters.ratio_table(spark.createDataFrame(texts, "text string, good boolean")).collect()}
    grams = {c: Counter(t[i : i + k] for t, g in texts if g == c for i in range(len(t)) for k in range(1, 5) if i + k <= len(t)) for c in (True, False)}
    s, total = url_filters.STRENGTH, {c: sum(len(t) for t, g in texts if g == c) for c in (True, False)}

    def chance(c, gram):
        if len(gram) == 1:
            return (grams[c][gram] + s / 33) / (total[c] + s)
        context = sum(n for g, n in grams[c].items() if len(g) == len(gram) and g[:-1] == gram[:-1])
        return (grams[c][gram] + s * chance(c, gram[1:])) / (context + s)

    for text in ("abc$", "cc.ab$", "b$"):
        own = sum(table.get(text[i : i + k], 0.0) for i in range(len(text)) for k in range(1, 5) if i + k <= len(text))
        true = sum(math.log(chance(True, text[max(0, i - 3) : i + 1]) / chance(False, text[max(0, i - 3) : i + 1])) for i in range(len(text)))
        assert own == pytest.approx(true)


def test_op3_held_out_accuracy(spark, sf_dir, docs):
    found = rows(spark, sf_dir, "op3_language_id")
    held = [i for i in docs if zlib.crc32(str(i).encode()) % 4 == 2]
    assert held == [i for i in docs if found[i]["held_out"]] or set(held) == {i for i in docs if found[i]["held_out"]}
    lettered = [i for i in held if any(c.isalpha() for c in docs[i]["text"])]
    assert sum(found[i]["lang_pred"] == docs[i]["lang"] for i in lettered) >= 0.95 * len(lettered)
    assert all(0 <= r["score"] <= 1 for r in found.values())


def test_op4_takes_targets(spark, sf_dir, docs):
    found = rows(spark, sf_dir, "op4_source_mixing")
    per = Counter()
    for i, r in found.items():
        assert r["size"] == len(WORD.findall(docs[i]["text"])) and r["taken"] <= 2 * r["size"]
        per[docs[i]["source"]] += r["taken"]
    for i, r in found.items():
        assert abs(per[docs[i]["source"]] - r["target"]) <= max(x["size"] for j, x in found.items() if docs[j]["source"] == docs[i]["source"])


def test_op4_targets_are_capped_and_shared():
    assert source_mixing.targets([10, 10, 10], [3, 1, 2]) == [20.0, 25 / 3, 50 / 3]
    assert source_mixing.targets([0, 0], [3, 1]) == [0.0, 0.0]
    tree = source_mixing.splitting_tree(__import__("numpy").array([7, 0, 25]), 8)
    assert tree.sum(0).tolist() == [7, 0, 25] and set(tree.sum(1).tolist()) == {4}


def test_op4_mix_draws_what_it_says(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    sized = source_mixing.sized_rows(docs)
    plan = source_mixing.plan(sized, 4)
    draws = {r["doc_id"]: r["draws"] for r in source_mixing.mix(sized, plan).collect()}
    got = Counter(r["doc_id"] for r in source_mixing.materialise(docs, plan, 5).collect())
    assert got == Counter({i: n for i, n in draws.items() if n})


def test_op5_restores_disguises(spark, sf_dir):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = toxicity.fit(docs, labels)
    for token, word in {"1d10t": "idiot", "m0r0n": "moron", "l o s e r": "loser", "stuuupid": "stupid", "tr4sh": "trash", "p.a.t.h.e.t.i.c": "pathetic"}.items():
        assert toxicity.viterbi(token, model.log_chance) == word
    texts = [(1, "Then the wh1ch is m0r0n anyway."), (2, "Then the which is here anyway."), (3, None), (4, ""), (5, "s t u p i d they said of l0ser")]
    scored = {r["doc_id"]: r for r in toxicity.score(spark.createDataFrame(texts, "doc_id long, text string"), model).collect()}
    assert [scored[i]["predicted"] for i in range(1, 6)] == [1, 0, 0, 0, 1]


def test_op5_held_out(spark):
    sf = "/root/testdata/sf0.01"
    found = rows(spark, sf, "op5_toxicity")
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    held = [i for i in labels if found[i]["held_out"]]
    assert sum(found[i]["predicted"] == labels[i] for i in held) >= 0.9 * len(held)


def test_op6_phrases_and_expressions(spark, sf_dir, docs):
    split = re.compile("[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    found = rows(spark, sf_dir, "op6_license_scans")
    for i, d in docs.items():
        words = split.findall(re.sub("[A-Z]", lambda m: m[0].lower(), d["text"]))
        at = [(k, label) for phrase, label in license_scans.BASE_PHRASES.items() for n in [len(phrase.split())] for k in range(len(words) - n + 1) if words[k : k + n] == phrase.split()]
        r = found[i]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"]) == (len(words), len(at), min((k for k, _ in at), default=None), max((k for k, _ in at), default=None))
        assert r["base_labels"] == ",".join(sorted({x for _, x in at})) and set(filter(None, r["base_labels"].split(","))) <= set(filter(None, r["labels"].split(",")))
    assert license_scans.postfix("a or b and c".split()) == ["a", "b", "c", "and", "or"]
    assert license_scans.postfix("( a or b ) with".split()) is None
    terms = license_scans.evaluate("(MIT OR GPL-2.0-only WITH Classpath-exception-2.0) AND BSD-3-Clause")
    assert terms.labels == {"mit", "gpl-2.0-only", "bsd-3-clause"} and terms.choices == 2 and terms.lightest == ("bsd-3-clause", "mit")
    assert license_scans.scan("// SPDX-License-Identifier: Apache-2.0 OR MIT\nunder the MIT license".encode())[5] == "apache-2.0,mit"


def test_op7_matches_direct_fingerprints(spark, sf_dir, docs):
    found = rows(spark, sf_dir, "op7_syncmer_prints")
    ordered = sorted(docs)
    edited = []
    for i, nxt in zip(ordered, [*ordered[1:], ordered[0]], strict=True):
        text, n = docs[i]["text"], len(docs[i]["text"])
        edited.append((i, text[: n - n // 4] + docs[nxt]["text"][: n // 4]))
        assert found[i]["n_chars"] == n and found[i]["edited_sha256"] == hashlib.sha256(edited[-1][1].encode()).hexdigest()
    direct = spark.createDataFrame(edited, "doc_id long, text string").select("doc_id", syncmer_prints.printed(syncmer_prints.sketch(syncmer_prints.syncmers(F.col("text")), F.col("text"))).alias("f"))
    assert all(found[r["doc_id"]]["edited_fingerprint"] == r["f"] for r in direct.collect())
    texts = Counter()
    for i, r in found.items():
        texts[docs[i]["text"], r["fingerprint"]] += 1
    assert len({t for t, _ in texts}) == len(texts)


def test_op8_components(spark, sf_dir, docs):
    found = rows(spark, sf_dir, "op8_simhash_dedup")

    def simhash(text):
        words = re.sub("[A-Z]", lambda m: m[0].lower(), text)
        words = WORD.findall(words)
        grams = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
        hashes = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    prints = {i: simhash(d["text"]) for i, d in docs.items()}
    root = {i: i for i in docs}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(docs)
    for a in ids:
        for b in ids:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 2 and find(a) != find(b):
                root[max(find(a), find(b))] = min(find(a), find(b))
    assert all(found[i]["fingerprint"] == f"{prints[i]:016x}" and found[i]["component_id"] == find(i) for i in docs)


def test_op8_anchors_lose_no_link(spark):
    import random

    rnd = random.Random(3)
    values = [rnd.getrandbits(64) for _ in range(40)]
    values += [v ^ (1 << rnd.randrange(64)) ^ (1 << rnd.randrange(64)) for v in values] + [0, 1, 1 << 63, 3 << 62, 7, 15]
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    at = {r["fp"]: set(r["a"]) for r in spark.createDataFrame([(v,) for v in signed], "fp long").select("fp", simhash_dedup.anchors(F.col("fp")).alias("a")).collect()}
    for a in signed:
        for b in signed:
            if ((a ^ b) & (1 << 64) - 1).bit_count() <= 2:
                assert at[a] & at[b]


def test_components_of_a_chain(spark):
    from lexdep.llm.simhash_dedup import components

    pairs = [(i + 1, i) for i in range(50)] + [(101, 100), (102, 100), (103, 102)]
    found = {r["node"]: r["root"] for r in components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert all(found[i] == 0 for i in range(1, 51)) and all(found[i] == 100 for i in (101, 102, 103))


def test_op9_law(spark, sf_dir, docs):
    found = rows(spark, sf_dir, "op9_byte_sharding")
    sizes, slots = Counter(), {}
    for i, r in found.items():
        raw = docs[i]["text"].encode()
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(raw) + 8, zlib.crc32(raw), "bytes", None)
        sizes[r["shard"]] += r["size"]
        slots.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and set(slots) <= set(range(24))
    target, most = sum(sizes.values()) / 24, max(r["size"] for r in found.values())
    assert all(abs(s - target) <= 2 * most for s in sizes.values())


def test_op10_like_the_library(spark, sf_dir, docs):
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    true = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    found = rows(spark, sf_dir, "op10_byte_bpe")
    sha = lambda s: hashlib.sha256(s).hexdigest()
    for i, d in docs.items():
        ids = true.encode_ordinary(d["text"])
        assert (found[i]["n_tokens"], found[i]["ids_sha256"], found[i]["decoded_sha256"]) == (len(ids), sha(" ".join(map(str, ids)).encode()), sha(d["text"].encode()))
    encoder = byte_bpe.Encoder(byte_bpe.read_vocabulary(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN))
    odd = ["", " ", "a" * 5000, "ab" * 900, "x" * 129, "日本語テキスト" * 50, "I'll don't  we're\u3000½²Ⅷ ٣ 🙂🙂", "\n\n \t a"]
    ids, counts = encoder.encode(odd)
    at = 0
    for text, n in zip(odd, counts, strict=True):
        assert ids[at : at + n].tolist() == true.encode_ordinary(text)
        at += n


def test_measures_of_a_hand_made_text():
    from lexdep.llm.arrow_text import Joined

    text = "one two three four five\nsix\none two three four five\nsix\n \nseven"
    out = quality_rules.base_measures(Joined([b"", text.encode(), b"x"]))
    assert [out[k].tolist() for k in ("n_words", "n_dup_lines", "n_repeat_words")] == [[0, 13, 1], [0, 2, 0], [0, 12, 0]]


def test_letters_and_empty_model():
    assert language_id.posterior(["abc"], language_id.LanguageModel((), __import__("numpy").zeros((8, 0)), __import__("numpy").zeros(0)))[0] == ["und"]
