"""Stages of the pipeline on a small corpus with planted cases."""

import random
import re

import corpus_pipeline as cp
from pyspark.sql import functions as F
from pairweave.llm import personal

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def corpus(spark):
    r = random.Random(1)
    word = lambda: r.choice(["the", "river", "runs", "quietly", "over", "stones", "and", "moss", "under", "trees"]) + r.choice(["", "s", "ing", "ed", "ly"])
    prose = lambda n: " ".join(" ".join(word() for _ in range(9)).capitalize() + "." for _ in range(n))
    good = [prose(r.randrange(8, 20)) for _ in range(60)]
    junk = [" ".join(r.choice(["BUY!!", "$$$", "CLICK!!", "WIN|"]) for _ in range(90)) for _ in range(30)]
    texts = good + junk + [good[0], good[1] + " tail", good[2] + " mail me at a.b@mail1.example.com now", None, ""]
    rows = [(k, t, "en", f"s{k % 2}", len(t or "")) for k, t in enumerate(texts)]
    return texts, spark.createDataFrame([*rows, rows[5], (None, good[3] + " more", "en", None, 3)], SCHEMA)


def test_stages(spark, tmp_path):
    texts, docs = corpus(spark)
    labels = spark.createDataFrame([(k, int(k < 60), 0) for k in range(90)], "doc_id long, quality int, toxic int")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    step = {}
    for name, stage in cp.STAGES:
        before = docs
        docs = stage(spark, docs, str(tmp_path))
        docs.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        step[name] = docs
        if name != "packing":
            assert docs.columns == before.columns
    kept = {x["doc_id"] for x in step["quality classifier"].collect()}
    assert set(range(60)) <= kept and len(kept & set(range(60, 90))) <= 2 and None in kept
    single = [x["doc_id"] for x in step["simhash near-dedup"].collect()]
    assert len(single) == len(set(single)) and {0, 1, 2} <= set(single) and not {90, 91} & set(single)
    masked = {x["doc_id"]: x for x in step["personal data"].collect()}
    assert set(masked) == set(single)
    assert all(not personal.base_spans(x["text"] or "") and x["n_chars"] == len(x["text"] or "") for x in masked.values())
    mixed = [x["doc_id"] for x in step["source mixing"].collect()]
    assert set(mixed) <= set(single) and all(mixed.count(k) <= 2 for k in set(mixed))
    packed = step["packing"].collect()
    assert {x["doc_id"] for x in packed} == set(mixed) and len({(x["sequence_id"], x["offset"]) for x in packed}) == len(packed)
    for name, stage in cp.STAGES:
        empty = stage(spark, step["personal data"].limit(0), str(tmp_path))
        assert empty.count() == 0, name


def test_rows_without_an_id_or_with_a_shared_one(spark, tmp_path):
    texts, docs = corpus(spark)
    labels = spark.createDataFrame([(k, int(k < 60), 0) for k in range(90)], "doc_id long, quality int, toxic int")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    more = [(None, texts[60], "en", "s0", 9), (None, texts[4], "en", "s0", 9), (500, texts[6], "en", "s0", 9), (501, texts[7] + " and more", "en", "s0", 9)]
    new = [texts[8][::-1], texts[9][::-1], texts[10][::-1]]
    more += [(None, new[0], "en", "s0", 9), (None, new[0], "en", "s1", 9), (501, new[1], "en", "s0", 9), (501, new[2], "en", "s0", 9)]
    docs = docs.filter("doc_id < 90").unionByName(spark.createDataFrame(more, SCHEMA))
    kept = [(x["doc_id"], x["text"]) for x in cp.keep_good(spark, docs, str(tmp_path)).collect()]
    assert (None, texts[60]) not in kept and (60, texts[60]) not in kept and (None, texts[4]) in kept
    single = [(x["doc_id"], x["text"]) for x in cp.drop_copies(spark, docs, "").collect()]
    assert (None, texts[4]) not in single and (4, texts[4]) in single and (500, texts[6]) not in single
    assert single.count((None, new[0])) == single.count((501, new[1])) == single.count((501, new[2])) == 1
    assert not [x for x in single if x[0] == 501 and x[1].endswith("and more")]


def test_whole_run(spark):
    out = cp.run(spark, "/root/testdata/sf0.001")
    assert {"doc_id", "start", "length", "sequence_id", "offset"} <= set(out.columns) and out.count() > 0


def test_stages_against_brute_force(spark, tmp_path):
    """Every stage's decisions, worked out row by row in Python."""
    import numpy as np

    from pairweave.llm import quality, simhash, words
    from pairweave.llm.queries import vocabulary

    r = random.Random(5)
    texts, docs = corpus(spark)
    more = [(200 + k, texts[k] if k % 3 else " ".join([*texts[k].split()[:-4], "other", "end"]), "de", None, 1) for k in range(0, 40, 2)]
    more += [(None, texts[50], "fr", "s1", 1), (300, "x", "fr", "s1", 1), (301, "x", "fr", "s0", 1), (7, texts[7], "en", "s1", len(texts[7])), (7, texts[7], "en", "s1", len(texts[7]))]
    docs = docs.unionByName(spark.createDataFrame(more, SCHEMA)).withColumn("__row", F.lit("clash")).withColumn("score", F.lit(3))
    labels = spark.createDataFrame([(k, int(k < 60), 0) for k in range(90)], "doc_id long, quality int, toxic int")
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    docs.write.parquet(str(tmp_path / "in"))
    docs = spark.read.parquet(str(tmp_path / "in"))
    rows = [tuple(x) for x in docs.collect()]
    as_text = lambda rows: sorted(map(repr, rows))

    moments = {}
    for c in (0, 1):
        x = np.array([quality.statistics(t) for k, t, *_ in rows if k is not None and k < 90 and int(k < 60) == c and not quality.held_out(k)])
        moments[c] = (float(len(x)), x.sum(0), x.T @ x)
    model = quality.discriminant(moments)
    good = [x for x in rows if model.score(quality.statistics(x[1])[None])[0] >= 0.5]
    assert as_text(tuple(x) for x in cp.keep_good(spark, docs, str(tmp_path)).collect()) == as_text(good) and 60 <= len(good) < len(rows)

    sets = [set(simhash.shingle_set(x[1], 5).tolist()) for x in rows]
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both, either = len(sets[i] & sets[j]), len(sets[i] | sets[j])
            if both >= 0.8 * either - 1e-9:
                a, b = group[i], group[j]
                group = [min(a, b) if g in (a, b) else g for g in group]
    single = [(x["doc_id"], x["text"]) for x in cp.drop_copies(spark, docs, "").collect()]
    assert len(single) == len(set(group))
    for g in set(group):
        mine = [rows[k] for k in range(len(rows)) if group[k] == g]
        least = min((x[0] for x in mine if x[0] is not None), default=None)
        assert any((least, x[1]) in single for x in mine if x[0] == least)

    tagger = personal.train(personal.sample_texts(docs))
    masked = sorted(str(x["text"]) for x in cp.mask_personal(spark, docs, "").collect())
    slow = []
    for x in rows:
        text = x[1]
        for _, a, b in sorted(personal.all_spans([text or ""], tagger)[1][0], key=lambda s: -s[1]):
            text = text[:a] + "<>" + text[b:]
        slow.append(str(text))
    marked = sorted(re.sub("<(email|ip|card|phone)>", "<>", t) for t in masked)
    assert marked == sorted(slow)

    mixed = [tuple(x) for x in cp.mix(spark, docs, "").collect()]
    assert {repr(x) for x in mixed} <= {repr(x) for x in rows}
    words_of = lambda x: len(re.findall(r"[^\x20\x09-\x0D]+", x[1] or ""))
    assert 0.9 * 1.5 <= sum(map(words_of, mixed)) / sum(map(words_of, rows)) <= 1.5 * 1.02
    assert all(mixed.count(x) <= 2 * rows.count(x) for x in set(mixed))

    ids = words.WordIds(vocabulary("word_bpe_49k.json"))
    packed = cp.pack(spark, docs, "").collect()
    want = sorted(str((x[0], len(ids.ids([x[1]])[0]) // 4 + 1)) for x in rows)
    assert sorted(str((x["doc_id"], x["doc_tokens"])) for x in packed if x["start"] == 0) == want
    assert sum(x["length"] for x in packed) == sum(len(ids.ids([x[1]])[0]) // 4 + 1 for x in rows)
