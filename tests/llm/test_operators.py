"""Each corpus operator against brute force on a small fixture with nulls, empties, ties, copies and clashing columns."""

import collections
import hashlib
import json
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from deid_engine.llm import chat, decontaminate, jaccard, langid, order_minhash, packing, pii, substring_dedup, suffix_dedup, token_counts

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, sequence_id string, key string"


def table(spark, rows):
    return spark.createDataFrame([(i, t, "en" if (i or 0) % 2 else "de", "s", None, "x", "y") for i, t in rows], SCHEMA)


def passage(seed, n):
    r = random.Random(seed)
    return " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7))) for _ in range(n))


def fixture():
    p = passage(1, 90)
    w = p.split()
    return [
        (1, p), (2, p), (3, None), (4, ""), (5, " \n\t "), (6, "x y " + " ".join(w[10:75]) + " z"), (7, " ".join(["a"] * 130)), (8, "q " + " ".join(["a"] * 60)),
        (9, " ".join(["ab", "cd"] * 60)), (10, passage(2, 3000)), (11, p.replace(w[40], "changed")), (12, "é😀 " + passage(3, 12)), (13, "One."), (13, "One."), (14, passage(4, 40) + " " + p),
    ]


@pytest.fixture(scope="module")
def docs(spark):
    return table(spark, fixture()).cache()


def test_tables_without_rows(spark, docs):
    none, bench = docs.limit(0), spark.createDataFrame([], "item_id long, text string")
    assert packing.pack_documents(none, "word_bpe_49k.json").count() == 0
    assert langid.identify(none).count() == 0
    assert pii.detection_digest(none).count() == 0
    assert substring_dedup.remove_repeats(none).count() == 0
    assert suffix_dedup.remove_repeats(none).count() == 0
    assert order_minhash.edited_fingerprints(none).count() == 0
    assert jaccard.similarity_join(none).count() == 0
    assert decontaminate.contamination_digest(none, bench).count() == 0
    assert token_counts.count_tokens(none, "byte_bpe_50k.json").count() == 0


def test_packing(docs):
    from deid_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = collections.Counter()
    for i, t in fixture():
        ids = [*tk.encode(t or "", add_special_tokens=False).ids, 0]
        for k in range(0, len(ids), 2048):
            part = ids[k : k + 2048]
            want[i, k // 2048, k, len(part), zlib.crc32(np.array(part, dtype="<u4").tobytes())] += 1
    got = packing.pack_documents(docs, "word_bpe_49k.json", with_ids=True).cache()
    rows = got.collect()
    assert collections.Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
    by = collections.defaultdict(list)
    for r in rows:
        by[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in by.values():
        at = 0
        for off, n in sorted(parts):
            assert off == at
            at += n
        assert at <= 2048
    assert all(len(r["ids"]) == r["length"] for r in packing.sequences(got).collect())


def test_open_bins_take_the_tightest_and_close_the_fullest():
    b = packing.OpenBins(10, 2)
    assert b.place(6) == (0, 0) and b.place(7) == (1, 0)
    assert b.place(3) == (1, 7)  # tightest, now full and closed
    assert b.place(8) == (2, 0) and b.place(9) == (3, 0)  # bin 2 was the fullest and closed
    assert b.place(4) == (0, 6) and b.place(2) == (4, 0)


def test_word_encoder_equals_tokenizer():
    from deid_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    texts = ["Don't STOP, now. I'm It's. 3.5 a.b. ...", "<|endoftext|>x. ÄÖ, É. 𝔘. é. \x1c a b", "A.,B. ß, İ."]
    ids, off = packing.WordEncoder(path).ids(pa.array(texts))
    tk = Tokenizer.from_file(path)
    assert [ids[a:b].tolist() for a, b in zip(off[:-1], off[1:], strict=True)] == [tk.encode(t, add_special_tokens=False).ids for t in texts]


def test_packing_workers_remember_no_words_after_a_partition(spark, docs):
    want = {tuple(r) for r in packing.token_pieces(docs, "word_bpe_49k.json", batch_bytes=1).collect()}
    assert {tuple(r) for r in packing.token_pieces(docs.repartition(4), "word_bpe_49k.json").collect()} == want

    def left(batches):
        from deid_engine.llm import packing as here

        for _ in batches:
            pass
        yield pa.RecordBatch.from_arrays([pa.array([len(here._ENCODERS)]), pa.array([sum(len(e.seen) for e in here._ENCODERS.values())])], names=["encoders", "words"])

    rows = spark.range(0, 64, 1, 4).mapInArrow(left, "encoders long, words long").collect()
    assert any(r["encoders"] for r in rows) and not any(r["words"] for r in rows)


def test_token_counts(docs):
    from deid_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = {r["doc_id"]: (r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts.count_tokens(docs, "byte_bpe_50k.json").collect()}
    for i, t in fixture():
        n = len(tk.encode(t or "", add_special_tokens=False).ids)
        assert got[i] == (len((t or "").encode()), n, n > 1024)
    hard = ["", "  a  b", "a   b\n\n\n c  ", "x<|endoftext|>y <|endoftext|>", "a" * 3000, "日本語　 x\x1c y", "don't we'll 'S", "a b c", "ab" * 2000]
    c = token_counts.counter(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert c.batch(pa.array(hard)).tolist() == [len(tk.encode(t, add_special_tokens=False).ids) for t in hard]


def test_language(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    got = langid.identify(d, per_language=40).join(d.select("doc_id", "lang"), "doc_id").where("held_out")
    n = got.count()
    assert n and got.where("lang = lang_pred").count() >= 0.9 * n
    odd = table(spark, [(1, None), (2, ""), (3, "123 ..."), (4, "Привет")])
    rows = {r["doc_id"]: r for r in langid.identify(odd.unionByName(odd.selectExpr("doc_id + 10 AS doc_id", "'the and of' AS text", "lang", "source", "n_chars", "sequence_id", "key"))).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 for i in (1, 2, 3)) and rows[4]["lang_pred"] != "und"
    assert langid.keep_identified(odd).columns == odd.columns


PII = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(x):
    return sum(int(c) if k % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for k, c in enumerate(reversed(x))) % 10 == 0


def base(text):
    out = []
    for rank, (kind, p) in enumerate(PII.items()):
        for m in re.finditer(p, text):
            v, n = m.group(), re.sub("[^0-9]", "", m.group())
            ok = {"email": True, "ip": kind != "ip" or all(int(q) <= 255 for q in v.split(".")), "card": 12 <= len(n) <= 19 and luhn(n), "phone": 9 <= len(n) <= 15}[kind]
            if ok:
                out.append((m.start(), rank, f"{kind}:{m.start()}:{m.end()}"))
    return ",".join(s for _, _, s in sorted(out))


def test_pii(spark):
    texts = ["a@b.c@d.e x@y.z_w@q.r @ a@b", "1.2.3.4.5.6.7.8 999.1.1.1 😀 0.0.0.0", "4111 1111 1111 1111, 4111-1111-1111-1112", "+1 (555) 555-0000 é +44 20 7946 0958", "x" * 40_000, "1" * 20_000, "10.0.0.1 " * 2000, 'token = "' + "0a1b2c3d4e" * 4 + '"', None, ""]
    d = table(spark, list(enumerate(texts)))
    rows = {r["doc_id"]: r for r in pii.detection_digest(d).collect()}
    for i, t in enumerate(texts):
        want = base(t or "")
        assert rows[i]["base_sha256"] == hashlib.sha256(want.encode()).hexdigest()
        assert set(filter(None, want.split(","))) <= set(rows[i]["spans"].split(","))
    assert "secret:" in rows[7]["spans"]
    out = {r["doc_id"]: r["text"] for r in pii.redact(d).collect()}
    assert out[4] == texts[4] and out[8] is None and out[3].startswith("[PHONE]") and "[SECRET]" in out[7]


def test_chat(spark):
    rows = [(1, 1, "assistant", "yes\\ <|done|> </s>"), (1, 0, "user", None), (1, None, "system", "s"), (2, 0, None, "[INST]"), (2, 0, None, "[INST]"), (3, -5, "assistant", "")]
    got = {r["conv_id"]: r for r in chat.conversation_query(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    said = "system\ns\nuser\n\nassistant\nyes\\ <|done|> </s>\n"
    assert got[1]["turns_sha256"] == hashlib.sha256(said.encode()).hexdigest()
    assert got[1]["loss_sha256"] == hashlib.sha256(b"yes\\ <|done|> </s>").hexdigest() and got[1]["loss_chars"] == 18
    assert got[2]["n_turns"] == 2 and got[3]["loss_chars"] == 0 and got[-7]["n_turns"] == 2
    layouts = ['{"conversations":[{"from":"human","value":"a"},{"from":"gpt","value":"b"}],"id":1}', '{"instruction":"a","input":"","output":"b"}', '{"prompt":"a","completion":"b"}', "{bad", None, '{"odd":1}']
    r = spark.createDataFrame(list(enumerate(layouts)), "conv_id long, record string")
    turns = chat.turns_of_records(r).orderBy("conv_id", "turn").collect()
    assert [(t["role"], t["text"]) for t in turns] == [("user", "a"), ("assistant", "b")] * 3
    assert chat.unmapped(r).count() == 3


def test_repeated_words(docs):
    words = [(i, re.findall("[^\x20\x09-\x0D]+", t or "")) for i, t in fixture()]
    least = {}
    for i, w in sorted(words, key=lambda x: x[0]):
        for k in range(len(w) - 49):
            least.setdefault(tuple(w[k : k + 50]), i)
    want = collections.Counter()
    for i, w in words:
        gone = [False] * len(w)
        for k in range(len(w) - 49):
            if least[tuple(w[k : k + 50])] < i:
                gone[k : k + 50] = [True] * 50
        left = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        want[i, len(w), sum(gone), hashlib.sha256(left.encode()).hexdigest()] += 1
    got = substring_dedup.remove_repeats(docs).collect()
    assert collections.Counter((r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in got) == want


def brute_repeated_bytes(texts):
    count = collections.Counter(t[k : k + 400] for _, t in texts for k in range(len(t) - 399))
    where = collections.defaultdict(set)
    for i, t in texts:
        for k in range(len(t) - 255):
            where[t[k : k + 256]].add(i)
    want = collections.Counter()
    for i, t in texts:
        gone, other = bytearray(len(t)), bytearray(len(t))
        for k in range(len(t) - 399):
            if count[t[k : k + 400]] > 1:
                gone[k : k + 400] = b"\1" * 400
        for k in range(len(t) - 255):
            if len(where[t[k : k + 256]]) > 1:
                other[k : k + 256] = b"\1" * 256
        left = bytes(c for c, g in zip(t, gone, strict=True) if not g)
        want[i, len(t), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(left).hexdigest(), sum(other)] += 1
    return want


def removed_bytes(docs, **options):
    return collections.Counter((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"], r["n_shared"]) for r in suffix_dedup.remove_repeats(docs, **options).collect())


@pytest.mark.parametrize("group", [1 << 20, 1])
def test_repeated_bytes(spark, group):
    p = passage(21, 70)  # some 380 bytes: shared, and removed only with what is around it
    q = passage(22, 120)
    more = [(100 + k, f"{passage(30 + k, 20)} {p} {passage(60 + k, 20)}") for k in range(5)] + [(120 + k, f"{passage(80 + k, 9)} {q} {passage(90 + k, k)}") for k in range(6)]
    more += [(130, f"{q} x {q}"), (131, "z" * 3000), (131, "z" * 3000), (132, "yz" * 700)]
    rows = fixture() + more
    assert removed_bytes(table(spark, rows), group_bytes=group) == brute_repeated_bytes([(i, (t or "").encode()) for i, t in rows])


def test_repeated_bytes_where_an_id_has_two_texts(spark):
    p = passage(5, 100)
    rows = [(1, p), (1, "other " + p), (None, p[:500]), (2, None)]
    got = removed_bytes(table(spark, rows))
    want = brute_repeated_bytes([(k, (t or "").encode()) for k, (_, t) in enumerate(rows)])
    assert got == collections.Counter({(rows[k[0]][0], *k[1:]): n for k, n in want.items()})


def test_two_stage_order_equals_plain_sort():
    r = random.Random(2)
    for _ in range(300):
        letters = r.choice([b"ab", b"abc", b"a", bytes(range(245))])
        parts = [bytes(r.choice(letters) for _ in range(r.randint(5, 60))) for _ in range(r.randint(1, 6))]
        parts += [parts[0][: r.randint(5, len(parts[0]))]]
        depth, starts = r.choice([8, 5, 13, 3]), np.array([r.randint(0, len(p)) for p in parts])
        s = suffix_dedup.SortedSuffixes(np.frombuffer(b"".join(parts), np.uint8), np.array([len(p) for p in parts]), starts, depth)
        every = [parts[p][i : i + depth] for p, i in zip(s.part, s.wanted - s.base[s.part], strict=True)]
        got = [every[k] for k in s.order]
        assert got == sorted(every) and sorted(s.order.tolist()) == list(range(len(every)))
        if got:
            common = [next((k for k in range(min(len(a), len(b))) if a[k] != b[k]), min(len(a), len(b))) for a, b in zip(got[:-1], got[1:], strict=True)]
            assert s.common_prefixes().tolist() == common


def test_order_minhash(spark, docs):
    rows = order_minhash.edited_fingerprints(docs).collect()
    text = {i: t or "" for i, t in fixture()}
    ids = sorted(text, reverse=True)
    after = {i: ids[(k + 1) % len(ids)] for k, i in enumerate(ids)}
    assert len(rows) == len(fixture())
    for r in rows:
        t, cut = text[r["doc_id"]], len(text[r["doc_id"]]) // 3
        assert r["n_chars"] == len(t)
        assert r["edited_sha256"] == hashlib.sha256((t[: len(t) - cut] + text[after[r["doc_id"]]][:cut]).encode()).hexdigest()
        assert 0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1
    by = {r["doc_id"]: r for r in rows}
    assert by[1]["fingerprint"] == by[2]["fingerprint"] and by[1]["near_next"] > by[10]["near_next"]


def test_similarity_join(docs):
    sets = []
    for i, t in fixture():
        w = re.findall("[^\x20\x09-\x0D]+", t or "")
        sets.append((i, {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())))
    links, root = collections.Counter(), {i: i for i, _ in sets}

    def find(a):
        while root[a] != a:
            a = root[a]
        return a

    for x, (i, a) in enumerate(sets):
        for y, (j, b) in enumerate(sets):
            if x != y and a and b and 5 * len(a & b) >= 4 * len(a | b):
                links[x] += 1
                lo, hi = sorted((find(i), find(j)))
                root[hi] = lo
    want = collections.Counter((i, find(i), links[x]) for x, (i, _) in enumerate(sets))
    for weight in (200_000, 150):
        got = jaccard.similarity_join(docs, block_weight=weight).collect()
        assert collections.Counter((r["doc_id"], r["class_id"], r["n_links"]) for r in got) == want


def test_bayes_bound_keeps_true_pairs():
    from fractions import Fraction

    least = jaccard.least_matches(Fraction("0.8"), 1e-9, 160)
    assert 0 < least < 128 * 0.8


def test_decontamination(spark):
    p = passage(9, 40)
    bench = spark.createDataFrame([(1, p), (2, "Two Words"), (3, None), (4, ""), (5, p)], "item_id long, text string")
    w = p.split()
    texts = ["zz " + " ".join(w[5:15]).upper() + "! zz", "no " + " ".join(w[5:14]) + " no", "so two, words here two words", None, "", " ".join(w)]
    got = {r["doc_id"]: r for r in decontaminate.contamination_digest(table(spark, list(enumerate(texts))), bench).collect()}
    assert [got[i]["n_hit"] for i in range(6)] == [10, 0, 4, 0, 0, 40]
    assert [got[i]["n_items"] for i in range(6)] == [2, 0, 1, 0, 0, 2]
    assert got[5]["items_sha256"] == hashlib.sha256(b"1,5").hexdigest()
    forced = decontaminate.contamination_digest(table(spark, list(enumerate(texts))), bench)
    spread = {r["doc_id"]: r["n_hit"] for r in decontaminate.contamination(table(spark, list(enumerate(texts))), bench, broadcast_rows=0).collect()}
    assert spread == {r["doc_id"]: r["n_hit"] for r in forced.collect()}


def test_decontamination_over_large_benchmarks(spark, sf):
    """Shuffled fingerprints give what broadcast ones give, and the plan has no cross or nested-loop join."""
    d, b = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    extra = d.selectExpr("doc_id", "text", "'x' AS words", "'y' AS code", "1 AS item_id")
    spread = decontaminate.contamination(extra, b, broadcast_rows=0)
    rows = lambda x: sorted((r["doc_id"], r["n_words"], r["n_hit"], r["contaminated"], tuple(r["items"]), str(r["spans"])) for r in x.collect())
    assert rows(spread) == rows(decontaminate.contamination(extra, b))
    plan = spread._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_long_pre_tokens_take_the_same_rounds():
    from deid_engine import _tokenizer_assets

    merger = token_counts.ArrayMerger(_tokenizer_assets.path("byte_bpe_50k.json"))
    r = random.Random(8)
    some = [bytes(r.choice(b"the ingabcd") for _ in range(r.randint(1, 250))) for _ in range(200)] + [b"a" * 501, b"ab" * 250, b"ha" * 255]
    together = merger.count(some)
    merger.LONG = 0
    assert (merger.count(some) == together).all()


def test_documents_whose_id_has_two_texts_are_joined_as_rows(spark):
    p = passage(12, 60)
    rows = [(13, p), (13, "\t \t"), (14, p + " end"), (None, p), (15, "alone here"), (15, p.upper())]
    got = sorted(((r["doc_id"], r["class_id"], r["n_links"]) for r in jaccard.similarity_join(table(spark, rows)).collect()), key=str)
    assert got == sorted([(13, 13, 2), (13, 13, 0), (14, 13, 2), (None, 13, 2), (15, 15, 0), (15, 15, 0)], key=str)


def test_chat_lists_of_mixed_elements_and_schemas(spark, monkeypatch):
    good = [{"role": "user", "content": "a", "value": "z"}, {"role": "assistant", "content": "b"}]
    lists = [good, [good[0], {"from": "gpt", "value": "lost"}], [{"role": "user"}, good[1]], [good[0], "lost"]]
    r = spark.createDataFrame([(i, json.dumps({"messages": m})) for i, m in enumerate(lists)], "conv_id long, record string")
    got = sorted((t["conv_id"], t["turn"], t["role"], t["text"]) for t in chat.turns_of_records(r).collect())
    assert got == [(0, 0, "user", "a"), (0, 1, "assistant", "b"), (2, 0, "user", ""), (2, 1, "assistant", "b")]
    assert {x["conv_id"] for x in chat.unmapped(r).collect()} == {1, 3}
    asked, real = [], chat.fingerprint_of
    monkeypatch.setattr(chat, "fingerprint_of", lambda *a: asked.append(a) or real(*a))
    rows = chat.turns_of_table(spark.createDataFrame([(5, 0, "user", "x")], "conv_id long, turn int, role string, text string"))
    assert asked and [tuple(t) for t in rows.collect()] == [(5, 0, "user", "x")]
    nested = spark.createDataFrame([(6, [("user", "x"), ("assistant", "y")])], "conv_id long, messages array<struct<role:string,content:string>>")
    assert sorted(t["text"] for t in chat.turns_of_table(nested).collect()) == ["x", "y"]


def test_pii_reach_and_length_have_no_bound(spark):
    key = "".join(random.Random(3).choice("abcdefABCDEFGHIJKLMNOP0123456789") for _ in range(400))
    d = spark.createDataFrame([(1, "mail " + ".".join(["1.2.3.4"] * 700) + "@example.org now"), (2, f'token = "{key}" end')], "doc_id long, text string")
    out = {r["doc_id"]: r["text"] for r in pii.redact(d).collect()}
    assert out[1] == "mail [EMAIL] now" and out[2] == 'token = "[SECRET]" end'


def test_order_minhash_equals_brute_force(spark, docs):
    import xxhash

    def signed(x, bits=64):
        x &= (1 << bits) - 1
        return x - (1 << bits) if x >> (bits - 1) else x

    def hashed(*parts):
        seed = 42
        for part, size in parts:
            seed = xxhash.xxh64(part if size is None else (part & ((1 << 8 * size) - 1)).to_bytes(size, "little"), seed=seed).intdigest()
        return signed(seed)

    def brute(text):
        words = ["", *(w for w in re.split(r"[ \t\n\x0B\f\r]+", text) if w), ""]
        seen, buckets = collections.Counter(), collections.defaultdict(list)
        for pos, pair in enumerate(zip(words, words[1:], strict=False)):
            h = signed(hashed(*((w.encode(), None) for w in pair)), 39)
            n = signed(hashed((h, 8), (seen[h], 4)), 39)
            seen[h] += 1
            buckets[n >> 33].append((n, pos))
        out = set()
        for bucket, found in buckets.items():
            in_text = sorted((pos, n) for n, pos in sorted(found)[:2])
            out.add(signed(bucket << 32 | hashed(*((n, 8) for _, n in in_text)) & 0xFFFFFFFF))
        return out

    def alike(a, b):
        every = {x >> 32 for x in a} | {x >> 32 for x in b}
        return len(a & b) / len(every) if every else 1.0

    texts = [t or "" for _, t in fixture()]
    table_of = spark.createDataFrame([(i, t, texts[(i + 1) % len(texts)]) for i, t in enumerate(texts)], "i int, a string, b string")
    a, b = order_minhash.signature(order_minhash.F.col("a")), order_minhash.signature(order_minhash.F.col("b"))
    got = table_of.select("i", a.alias("a"), b.alias("b")).select("*", order_minhash.likeness(order_minhash.F.col("a"), order_minhash.F.col("b")).alias("near")).collect()
    for r in got:
        mine, other = brute(texts[r["i"]]), brute(texts[(r["i"] + 1) % len(texts)])
        assert set(r["a"]) == mine and len(r["a"]) == len(mine)
        assert abs(r["near"] - alike(mine, other)) < 1e-12
