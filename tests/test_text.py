"""Tokens, markup, rewriting, the field model's numerics, linkage."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from deid_engine import policy, synth
from deid_engine.functions.text import FeatureRegistry, explain_features, strip_html, tokenize, tokens
from deid_engine.operators import annotation, crf, linking, measures, rules
from deid_engine.operators.components import connected_components
from deid_engine.queries import texts

SENTENCE = "History: 61 year old male, chart QX-31-70815, seen 3/9/07. Größe é ñ."


def test_token_offsets(spark):
    d = spark.createDataFrame([(1, SENTENCE), (2, ""), (3, None), (4, "😀 a1b " * 900)], "id long, text string")
    t = tokenize(d, "id")
    bad = t.join(d, "id").where("substr(text, start + 1, stop - start) <> token")
    assert bad.count() == 0 and t.where("id IN (2, 3)").count() == 0 and t.where("id = 4").count() == 3600


def test_worked_sentence(spark):
    docs = spark.createDataFrame([(1, SENTENCE)], "report_id long, text string")
    found = [("Age", "61"), ("Gender", "male"), ("RecordNo", "QX-31-70815")]
    spans = spark.createDataFrame([(1, SENTENCE.index(v), SENTENCE.index(v) + len(v), n, v) for n, v in found], "report_id long, start int, stop int, label string, value string")
    marked = rules.render_markup(docs, spans, "report_id")
    assert "<Age>61</Age> year old <Gender>male</Gender>" in marked.first()["marked"]
    text, back = rules.parse_markup(marked, "report_id")
    assert text.first()["text"] == SENTENCE and sorted(back.collect()) == sorted(spans.collect())
    out = rules.rewrite(docs, spans, "report_id", {"Age": "remove", "Gender": "keep", "RecordNo": "mask"}).first()["text"]
    assert out == SENTENCE.replace("61", "", 1).replace("QX-31-70815", "**-**-*****")


def test_markup_of_special_characters(spark):
    text = "a < b & <c> Ann d"
    docs = spark.createDataFrame([(1, text), (2, text)], "id long, text string")
    spans = spark.createDataFrame([(1, 12, 15, "Name", "Ann")], "id long, start int, stop int, label string, value string")
    texts, back = rules.parse_markup(rules.render_markup(docs, spans, "id"), "id")
    assert {r["text"] for r in texts.collect()} == {text} and back.collect() == spans.collect()


def test_overlaps_are_resolved(spark):
    s = spark.createDataFrame([(1, 0, 5, "A", "x", 1), (1, 3, 9, "B", "y", 2), (1, 9, 12, "C", "z", 0), (1, 0, 12, "D", "w", 0)], "id long, start int, stop int, label string, value string, priority int")
    assert sorted(r["label"] for r in rules.resolve_overlaps(s, "id").collect()) == ["B", "C"]


def test_features_toggle(spark):
    d = spark.createDataFrame([(1, "Dr House 42 !")], "id long, text string")
    reg = FeatureRegistry()
    for n in reg.spec():
        reg.disable(n)
    reg.enable("caps").enable("is_number")
    got = [r["features"] for r in explain_features(d, "id", reg).orderBy("pos").collect()]
    assert got == [["caps=initial", "is_number=false"], ["caps=initial", "is_number=false"], ["caps=none", "is_number=true"], ["caps=none", "is_number=false"]]


def test_html(spark):
    d = spark.createDataFrame([("<p>a&amp;b<script>x<1</script><!-- n --> c</p>",), (None,)], "h string")
    assert [r[0] for r in d.select(strip_html(F.col("h"))).collect()] == ["a&b c", ""]


def test_field_numerics_by_enumeration():
    rng = np.random.default_rng(1)
    n, labels = 4, 3
    u, s, t = rng.integers(-3, 4, (n, labels)).astype(float), rng.integers(-2, 3, labels).astype(float), rng.integers(-2, 3, (labels, labels)).astype(float)
    every = list(itertools.product(range(labels), repeat=n))
    score = np.array([s[y[0]] + sum(u[i, y[i]] for i in range(n)) + sum(t[y[i - 1], y[i]] for i in range(1, n)) for y in every])
    z, node, edge = crf.forward_backward(u, s, t)
    p = np.exp(score - z)
    assert np.isclose(z, np.log(np.exp(score).sum())) and np.isclose(p.sum(), 1)
    for i in range(n):
        for k in range(labels):
            assert np.isclose(node[i, k], sum(q for q, y in zip(p, every, strict=True) if y[i] == k))
    assert np.isclose(edge.sum(), n - 1)
    best = crf.viterbi(u, s, t)
    assert np.isclose(score[every.index(tuple(best))], score.max())


def test_field_learns_and_likelihood_grows(spark, sf):
    labels = ["O", *synth.LABELS]
    r, g, reg = synth.reports(spark, sf).where("report_id < 60").select("report_id", "text"), synth.gold(spark, sf).where("report_id < 60"), FeatureRegistry()
    m = crf.fit(crf.sequences(r.where("report_id % 4 > 0 OR report_id < 40"), "report_id", reg, bits=12, gold=g, labels=labels), labels, bits=12, most_rounds=8)
    assert all(b <= a + 1e-6 for a, b in zip(m.log, m.log[1:], strict=False))
    got = measures.span_scores(crf.tag(r, "report_id", m, reg), g).where("label = 'ALL'").first()
    assert got["f1"] > 700_000


def test_batched_recursions_equal_single_ones():
    rng = np.random.default_rng(4)
    sizes = [3, 1, 7, 0, 4, 1]
    off = np.concatenate([[0], np.cumsum(sizes)])
    u, s, t = rng.normal(size=(off[-1], 4)), rng.normal(size=4), rng.normal(size=(4, 4))
    z, node, edges = crf.forward_backward_all(u, off, s, t)
    path = crf.viterbi_all(u, off, s, t)
    total = np.zeros((4, 4))
    for k, n in enumerate(sizes):
        if n:
            part = slice(off[k], off[k + 1])
            one = crf.forward_backward(u[part], s, t)
            assert np.isclose(z[k], one[0]) and np.allclose(node[part], one[1])
            assert (path[part] == crf.viterbi(u[part], s, t)).all()
            total += one[2]
    assert np.allclose(edges, total)


def test_annotation_store_and_corrections(spark):
    span = lambda *rows: spark.createDataFrame(rows, "report_id long, start int, stop int, label string, value string")
    store = annotation.AnnotationStore(spark).tag(span((1, 0, 3, "Name", "Ada"), (1, 5, 7, "Age", "40")), "predicted")
    store.remove(span((1, 5, 7, "Age", "40"))).correct(span((1, 0, 3, "Name", "Ada")), "Diagnosis").tag(span((2, 1, 2, "Age", "9")))
    assert sorted((r["report_id"], r["label"]) for r in store.current().collect()) == [(1, "Diagnosis"), (2, "Age")]
    pred, gold = span((1, 0, 3, "Name", "x"), (1, 4, 5, "Age", "y")), span((1, 0, 3, "Name", "x"), (1, 8, 9, "Age", "z"))
    wrong, missed = annotation.corrections(pred, gold)
    assert [r["start"] for r in wrong.collect()] == [4] and [r["start"] for r in missed.collect()] == [8]
    assert annotation.corrections(pred, gold, error=1.0)[0].isEmpty()
    with pytest.raises(ValueError):
        annotation.choose(pred, 1, "no such", None, FeatureRegistry())


def test_linked_values_are_features(spark):
    reg = FeatureRegistry().with_linked()
    d = spark.createDataFrame([(1, "Ada met Bo", [("Name", "ADA Lovelace")]), (2, "Ada", None)], "id long, text string, known array<struct<label:string,value:string>>")
    got = {r["id"]: r["f"] for r in d.select("id", reg.strings(tokens(F.col("text")), F.col("known")).alias("f")).collect()}
    assert [f[0] for f in got[1]] == ["linked=Name", "linked=none", "linked=none"] and got[2][0][0] == "linked=none"


def test_markup_that_does_not_close_is_text(spark):
    d = spark.createDataFrame([(1, "<Age>77</Name> <Age>4</Age>")], "id long, marked string")
    assert [r["value"] for r in rules.parse_markup(d, "id")[1].collect()] == ["4"]


def test_perfect_and_empty_scores(spark, sf):
    g = synth.gold(spark, sf).where("report_id < 50")
    assert measures.span_scores(g, g).where("label = 'ALL'").first()["f1"] == 1_000_000
    assert measures.correction_cost(g.limit(0), g).first()["added"] == g.count()


def test_no_identifier_leaks(spark, sf):
    d, g = synth.reports(spark, sf).select("report_id", "text"), synth.gold(spark, sf)
    out = rules.rewrite(d, g, "report_id", policy.LABEL_POLICY.actions("full"))
    assert measures.leak_rate(out, g, ["Name", "RecordNo", "AccountNo", "Address"]).where("readable > 0").count() == 0


def test_em_recovers_matches(spark):
    rows = [(2, 2, 90), (2, 0, 8), (0, 2, 10), (0, 0, 900), (None, 2, 5)]
    m = linking.fit_em(spark.createDataFrame(rows, "a int, b int, pairs long"), ["a", "b"])
    assert m.m[0, 2] > 0.8 and m.u[0, 2] < 0.1 and 0.03 < m.prior < 0.2


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(1, 30)] + [(50, 51), (51, 50), (60, 60)], "a long, b long")
    got = {r["node"]: r["label"] for r in connected_components(e).collect()}
    assert all(got[i] == 1 for i in range(1, 31)) and got[50] == got[51] == 50 and 60 not in got
    assert connected_components(e.limit(0)).count() == 0


def test_conflicts(spark):
    v = spark.createDataFrame([(1, "age", "40"), (1, "age", "41"), (1, "age", "40"), (2, "age", "b"), (2, "age", "a")], "e long, attribute string, value string")
    assert {(r[0], r[2]) for r in linking.resolve(v, "e").collect()} == {(1, "40"), (2, "a")}


def test_every_report_is_trained_on_or_scored(spark, sf):
    train, held, _, truth = texts._split(spark, sf)
    ids = [{r[0] for r in x.select("report_id").collect()} for x in (train, held)]
    assert len(ids[0]) == texts.TRAIN_REPORTS and not ids[0] & ids[1]
    assert ids[0] | ids[1] == {r[0] for r in synth.reports(spark, sf).select("report_id").collect()}
    for name in ("crf_train_report", "svm_binary_report"):
        got = getattr(texts, name)(spark, sf).where("label = 'ALL'").first()
        inside = tokenize(held, "report_id").join(truth.select("report_id", F.col("start").alias("s"), F.col("stop").alias("e")), "report_id").where("s <= start AND stop <= e")
        assert got["tp"] + got["fn"] == (truth.count() if name == "crf_train_report" else inside.select("report_id", "start", "stop").distinct().count())


def test_annotation_cycle_scores_every_other_report(spark, sf, monkeypatch):
    seen = {}
    monkeypatch.setattr(annotation, "run_loop", lambda pool, gold, held, labels, batch, rounds, **options: seen.update(pool=pool, gold=gold, held=held, n=batch * rounds) or [dict.fromkeys("abcdef", 0)])
    texts.annotation_curve(spark, sf)
    assert seen["pool"].count() == seen["n"] and seen["held"].count() == synth.reports(spark, sf).count() - seen["n"]
    assert seen["gold"].count() == synth.gold(spark, sf).count()


def test_audit_features_cover_every_report(spark, sf):
    assert texts.audit_features(spark, sf).select("report_id").distinct().count() == synth.reports(spark, sf).count()


def test_decoders_over_given_weights_equal_enumeration(spark):
    r, n = np.random.default_rng(3), 3
    start, trans = r.integers(-2, 3, n).astype(float), r.integers(-2, 3, (n, n)).astype(float)
    given = {i: r.integers(-3, 4, (size, n)).astype(float) for i, size in enumerate((1, 4, 2, 5))}
    rows = [(i, u.tolist(), [k % n for k in range(len(u))]) for i, u in given.items()] + [(8, [], []), (9, None, None)]
    seqs = spark.createDataFrame(rows, "id long, u array<array<double>>, y array<int>")
    got = {how: crf.decode(seqs, "id", start, trans, how).collect() for how in crf.DECODED}
    assert {x["id"] for xs in got.values() for x in xs} == set(given)
    for i, u in given.items():
        def total(y, u=u):
            return start[y[0]] + sum(u[k, x] for k, x in enumerate(y)) + sum(trans[a, b] for a, b in zip(y, y[1:], strict=False))

        every = {y: total(y) for y in itertools.product(range(n), repeat=len(u))}
        z = np.log(sum(np.exp(s) for s in every.values()))
        score = next(x for x in got["score"] if x["id"] == i)
        assert score["score"] == every[tuple(k % n for k in range(len(u)))] and abs(score["log_z"] - z) < 1e-9
        path = tuple(x["label"] for x in sorted(x for x in got["viterbi"] if x["id"] == i))
        assert every[path] == max(every.values())
        for x in (x for x in got["posterior"] if x["id"] == i):
            assert abs(x["p"] - sum(np.exp(s - z) for y, s in every.items() if y[x["pos"]] == x["label"])) < 1e-9


def test_gold_in_one_pass_equals_its_sql(spark, sf):
    from deid_engine import catalog

    one, sql_ = synth.gold(spark, sf), catalog.sql(spark, sf, synth.GOLD)
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, sql_.collect())) and one.columns == sql_.columns


def test_scaled_posteriors_equal_those_by_logarithms():
    rng = np.random.default_rng(5)
    off = np.array([0, 1, 1, 9, 40])
    for wide in (1.0, 20.0, 200.0):
        u, s, t = rng.normal(size=(40, 4)) * wide, rng.normal(size=4), rng.normal(size=(4, 4)) * 3
        got = crf.posteriors_all(u, off, s, t)
        assert np.allclose(got, crf.forward_backward_all(u, off, s, t)[1], atol=1e-9) and np.allclose(got.sum(axis=1), 1)


def test_models_of_one_pass_tag_as_each_alone(spark):
    docs = spark.createDataFrame([(1, "Anna 12 of Rome"), (2, None), (3, "7 Bob")], "report_id long, text string")
    rng, models = np.random.default_rng(1), {}
    for drop in ("", "caps"):
        reg = FeatureRegistry()
        if drop:
            reg.disable(drop)
        models[drop] = crf.CrfModel(["O", "A", "B"], 6, rng.normal(size=(1 << 6) * 3 + 3 + 9)), reg
    both = crf.tag_each(docs, "report_id", models)
    scores = measures.span_scores_each(both, both.where("model = ''"), "model", list(models))
    for name, (m, reg) in models.items():
        alone = crf.tag(docs, "report_id", m, reg)
        assert sorted(map(tuple, both.where(F.col("model") == name).drop("model").collect())) == sorted(map(tuple, alone.collect()))
        want = measures.span_scores(alone, both.where("model = ''"))
        assert sorted(map(tuple, scores.where(F.col("model") == name).drop("model").collect())) == sorted(map(tuple, want.collect()))


def test_reports_to_tag_are_dealt_over_the_cores(spark, sf):
    assert texts._split(spark, sf)[1].rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism


def test_candidate_pairs_shuffle_no_pair(spark):
    a = spark.createDataFrame([(1, "ann", "1", "x"), (2, "bob", "1", None), (3, "cid", None, "x"), (4, None, None, None)], "ra long, na string, za string, ba string")
    b = spark.createDataFrame([(7, "ann", "1", "x"), (8, "bo", "2", "x"), (9, "dan", "1", "y")], "rb long, nb string, zb string, bb string")
    got = linking.candidate_pairs(a, b, "ra", "rb", [(F.col("za"), F.col("zb")), (F.col("ba"), F.col("bb"))], [linking.Comparator("c", "na", "nb", 1)])
    assert sorted(map(tuple, got.collect())) == [(1, 7, 2), (1, 8, 0), (1, 9, 0), (2, 7, 0), (2, 9, 0), (3, 7, 0), (3, 8, 0)]
    assert "Aggregate" not in got._jdf.queryExecution().toString()
    best = linking.best_match(got.withColumn("weight", F.col("c").cast("double")).withColumn("decision", F.lit("match")), "ra", "rb")
    assert sorted(map(tuple, best.select("ra", "rb", "c").collect())) == [(1, 7, 2), (2, 7, 0), (3, 7, 0)] and best.columns == ["ra", "rb", "c", "weight", "decision"]


def test_batch_features_equal_those_of_expressions(spark):
    import pyarrow as pa

    from deid_engine.functions import ragged

    texts_ = ["Anna-Lena O'Neil (MR-12-001234), 45. Ünal İstanbul ΣΑΣ 中文 x²y Ⅳ 🙂a e\u0301", None, "", "one", "  HELLO helloWorld " + "long" * 20 + "\tz\x85q "]
    known = [[("Name", "Anna Lena"), ("Address", "lena 45"), ("Zipcode", None)], None, [], [("Name", "ONE two")], None]
    reg = FeatureRegistry().with_linked()
    d = spark.createDataFrame(list(zip(range(5), texts_, known, strict=True)), "id long, text string, known array<struct<label:string,value:string>>")
    want = d.select("id", tokens(F.col("text")).alias("t"), "known").select("id", "t", reg.hashed(F.col("t"), 14, F.col("known")).alias("f")).orderBy("id").collect()
    got = ragged.batch_tokens(pa.array(texts_))
    of, label, value = zip(*((i, a, v) for i, k in enumerate(known) for a, v in k or []), strict=True)
    table = ragged.HashedFeatures(got, reg.columns(), 14, (np.array(of), pa.array(label), pa.array(value))).table()
    for i, row in enumerate(want):
        part = slice(got.off[i], got.off[i + 1])
        assert [(x["start"], x["stop"], x["token"]) for x in row["t"]] == list(zip(got.start[part].tolist(), got.stop[part].tolist(), [got.words[k].as_py() for k in got.word[part].tolist()], strict=True))
        assert [list(f) for f in row["f"]] == table[part].tolist()


def test_annotation_cycle_takes_held_out_spans_apart(spark, sf):
    r, g = synth.reports(spark, sf).where("report_id < 60").select("report_id", "text"), synth.gold(spark, sf).where("report_id < 60")
    run = lambda gold, **options: annotation.run_loop(r.where("report_id < 20"), gold, r.where("report_id >= 20"), texts.LABELS, 10, 2, train_rounds=3, **options)
    assert run(g) == run(g.where("report_id < 20"), truth=g.where("report_id >= 20"))


def test_tokens_within_spans_equal_a_join(spark, sf):
    r, g = synth.reports(spark, sf).where("report_id < 90").select("report_id", "text"), synth.gold(spark, sf).where("report_id < 80")
    extra = spark.createDataFrame([(1, 0, 4), (1, 2, 30), (1, 5, 5), (2, 0, 10_000)], "report_id long, start int, stop int")
    spans = g.select("report_id", "start", "stop").unionByName(extra)
    s = spans.select("report_id", F.col("start").alias("s"), F.col("stop").alias("e"))
    want = tokenize(r, "report_id").join(s, "report_id").where("s <= start AND stop <= e").drop("s", "e").distinct()
    got = tokenize(r, "report_id", within=spans)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_binary_spans_equal_the_library_s_predictions(spark, sf):
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.feature import HashingTF

    r, g, reg = synth.reports(spark, sf).where("report_id < 60").select("report_id", "text"), synth.gold(spark, sf).where("report_id < 60"), FeatureRegistry()
    train, key = r.where("report_id < 20"), "report_id"
    listed = r.select(key, tokens(F.col("text")).alias("t")).withColumn("f", reg.strings(F.col("t")))
    each = listed.select(key, F.explode(F.arrays_zip("t", "f")).alias("x")).select(key, "x.t.start", "x.t.stop", "x.t.token", F.col("x.f").alias("words"))
    inside = tokenize(train, key, within=g).select(key, "start", F.lit(1.0).alias("label"))
    tf = HashingTF(inputCol="words", outputCol="features", numFeatures=64, binary=True)
    m = LinearSVC(maxIter=4, regParam=0.001).fit(tf.transform(each.where("report_id < 20").join(inside, [key, "start"], "left").fillna(0.0, ["label"])))
    want = {tuple(x) for x in m.transform(tf.transform(each)).where("prediction = 1").select(key, "start", "stop", "token").collect()}
    got = [(x[key], x["start"], x["stop"], x["value"]) for x in crf.binary_svm_spans(train, r, key, reg, g, bits=6, rounds=4).collect()]
    assert len(got) == len(set(got)) and len(want) > 50 and len(set(got) ^ want) <= len(want) // 100


def test_rewrite_carries_a_text_once(spark):
    d = spark.createDataFrame([(1, "x", "abcdef"), (2, "y", None), (3, "z", "q")], "report_id long, other string, text string")
    s = spark.createDataFrame([(1, 1, 3, "Name", "bc")], "report_id long, start int, stop int, label string, value string")
    got = rules.rewrite(d, s, "report_id", {"Name": "tag"})
    assert sorted(map(tuple, got.collect())) == [(1, "x", "a[Name]def"), (2, "y", None), (3, "z", "q")] and got.columns == d.columns
    rows = next(x for x in got._jdf.queryExecution().analyzed().toString().splitlines() if "AS row" in x)
    assert "text" not in rows[rows.index("struct(") : rows.index("AS row")]


def test_feedback_runs_again_on_changed_texts_only(spark):
    docs = spark.createDataFrame([(1, "MR-1 Ada"), (2, "nothing"), (3, "MR-9 Ada")], "report_id long, text string")
    values = spark.createDataFrame([(7, "RecordNo", "MR-1"), (7, "Name", "Ada")], "entity_id long, label string, value string")
    seen = []

    def extract(d):
        seen.append(sorted(r[0] for r in d.select("report_id").collect()))
        number = d.select("report_id", F.lit("RecordNo").alias("label"), F.explode(F.regexp_extract_all("text", F.lit("MR-[0-9]"), F.lit(0))).alias("value"))
        return number.unionByName(linking.lookup(d, "report_id")).distinct()

    got = linking.feedback_loop(docs, "report_id", extract, values)
    assert {tuple(x) for x in got.spans.collect()} == {(1, "RecordNo", "MR-1"), (1, "Name", "Ada"), (3, "RecordNo", "MR-9")}
    assert got.settled and got.counts == [2, 3, 3] and seen == [[1, 2, 3], [1], []]


def test_ablation_drops_every_feature_once(spark, sf, monkeypatch):
    fitted, fit = [], crf.fit
    monkeypatch.setattr(crf, "fit", lambda seqs, labels, most_rounds: fitted.append(most_rounds) or fit(seqs.limit(20), labels, most_rounds=1))
    got = texts.feature_ablation(spark, sf).collect()
    assert sorted(x["dropped"] for x in got) == sorted(["", *FeatureRegistry().spec()]) and len(fitted) == len(got)
    assert len({x["tp"] + x["fn"] for x in got}) == 1
