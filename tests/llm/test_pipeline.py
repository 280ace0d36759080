"""The pipeline stage by stage against what each stage must keep."""

import collections
import random

from pyspark.sql import functions as F

import __spark_entry__
import corpus_pipeline


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, seen = docs.columns, {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        seen[name] = before, docs
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns
    before, after = seen["exact dedup"]
    low = F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    assert {r[0] for r in before.groupBy(low.alias("t")).agg(F.max("doc_id")).select("max(doc_id)").collect()} == {r.doc_id for r in after.collect()}
    before, after = seen["near dedup"]
    assert after.count() <= before.count() and after.select("doc_id").distinct().count() == after.count()
    before, after = seen["mixing"]
    copies = collections.Counter(r.doc_id for r in after.collect())
    assert set(copies) <= {r.doc_id for r in before.collect()} and max(copies.values()) <= 2
    before, after = seen["packing"]
    assert collections.Counter(r.doc_id for r in after.where("piece = 0").collect()) == copies
    assert after.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 4096").count() == 0


def test_registered():
    names = __spark_entry__.queries()
    assert "pipeline" in names and sorted(int(n[2:].split("_")[0]) for n in names if n.startswith("op")) == list(range(1, 11))


def test_near_stage_reaches_similarity_of_four_fifths(spark, sf):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(3000)]
    rows = []
    for i in range(60):
        text = [rng.choice(words) for _ in range(rng.randint(60, 200))]
        rows.append(text)
        for k in range(rng.randint(0, 3)):
            copy = list(text)
            for _ in range(k + 1):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            rows.append(copy)
    rows += [["a"], ["a", "b"], ["A", "b"], []]
    sets = [{tuple(w.lower() for w in t[j : j + 5]) for j in range(max(1, len(t) - 4))} for t in rows]
    label = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both >= 0.8 * (len(sets[i]) + len(sets[j]) - both):
                a, b = label[i], label[j]
                label = [min(a, b) if x in (a, b) else x for x in label]
    table = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(rows)] + [(None, "a")], "doc_id long, text string")
    got = corpus_pipeline.near(spark, table, sf).collect()
    assert sorted(r.doc_id for r in got if r.doc_id is not None) == sorted(set(label)) and len(got) == len(set(label)) + 1


WIDE = "doc_id long, text string, lang string, source string, n_chars long, h string, size string, shard string, maybe string, text_hash string, sid string"


def wide(spark, rows):
    """Documents whose further columns bear the stages' own names."""
    return spark.createDataFrame([(i, t, "en", s, len(t or ""), "h", "size", "shard", "maybe", "x", "y") for i, t, s in rows], WIDE)


ODD = [(1, None, "a"), (2, "", "a"), (3, "   \n", None), (4, "Hello World again and again", "b"), (4, "Hello World again and again", "b"), (5, "hello world AGAIN and again", "b"), (6, "Ünïcode tëxt ÄÖÜ", "a"), (7, "word " * 9000, "c"), (None, "no id", "a"), (None, "no id", "a"), (9, "x" * 70000, None)]


def test_odd_rows_through_every_stage(spark, sf):
    """Null texts and ids, empty and very long texts, repeated rows, ties, clashing names: each stage's defined result."""
    table = wide(spark, ODD)
    toxic, exact, near, mixed = (dict(corpus_pipeline.STAGES)[n] for n in ("toxicity", "exact dedup", "near dedup", "mixing"))
    kept = toxic(spark, table, sf)
    assert kept.columns == table.columns and collections.Counter((r.doc_id, r.text) for r in kept.collect()) == collections.Counter((i, t) for i, t, _ in ODD)
    once = exact(spark, table, sf)
    assert once.columns == table.columns and sorted(str(r.doc_id) for r in once.collect()) == ["2", "3", "5", "6", "7", "9", "None"]
    apart = near(spark, table, sf)
    assert apart.columns == table.columns
    # the texts without words are one group, the two spellings another; rows without an id stay; 4 stands once
    assert sorted(str(r.doc_id) for r in apart.collect()) == ["1", "4", "6", "7", "9", "None", "None"]
    out = mixed(spark, table, sf)
    assert out.columns == table.columns and {r.doc_id for r in out.where("doc_id is not null").collect()} >= {1, 2, 3}
    placed = corpus_pipeline.packed(spark, table, sf)
    assert collections.Counter(r.doc_id for r in placed.where("piece = 0").collect()) == collections.Counter(i for i, _, _ in ODD)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, wide(spark, []), sf).count() == 0, name


def test_toxic_documents_go_and_clean_ones_stay(spark, sf):
    """The stage keeps exactly the documents that the operator does not call toxic, and these agree with the labels."""
    from closurelake.llm import toxicity

    table = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet")
    labels = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/labels.parquet")
    kept = {r.doc_id for r in corpus_pipeline.clean(spark, table, sf.replace("0.001", "0.01")).select("doc_id").collect()}
    lexicon = toxicity.learn(table, labels)
    texts = {r.doc_id: r.text for r in table.select("doc_id", "text").collect()}

    def slow(text):
        """Every entry looked for at every place, without an automaton."""
        words = f" {' '.join(toxicity.fold(text or ''))} "
        places = lambda p: [k for k in range(len(words)) if words.startswith(p, k)]
        freed = [(k, k + len(e) + 1) for e in lexicon.exceptions for k in places(f" {e} ")]
        total = 0.0
        for e, w in lexicon.weights.items():
            p = f" {e[:-1]}" if e.endswith("*") else f" {e} "
            total += sum(w for k in places(p) if not any(a <= k and k + len(p) - 1 <= b for a, b in freed))
        import math

        a, b, c = lexicon.factors
        n = len(words.split())
        return 1 / (1 + math.exp(-max(-40, min(40, a + b * math.log1p(total) + c * math.log1p(100 * total / (n + 10))))))

    some = sorted(texts)[:150]
    scores = dict(zip(some, lexicon.scores([texts[i] for i in some]).tolist(), strict=True))
    assert all(abs(scores[i] - slow(texts[i])) < 1e-9 for i in some)
    assert {i for i in some if scores[i] < toxicity.THRESHOLD} == kept & set(some)
    truth = {r.doc_id: r.toxic for r in labels.collect()}
    assert sum((i in kept) == (truth[i] == 0) for i in truth if i in texts) >= 0.95 * sum(i in texts for i in truth)
