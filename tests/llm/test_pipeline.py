"""The pipeline on a small corpus with planted cases, and the registered queries."""

import random

import __spark_entry__ as entry
import corpus_pipeline


def corpus(tmp_path, spark):
    r = random.Random(9)
    word = [f"{a}{b}" for a in ("lor", "mip", "sun", "dol", "tar", "vek", "qua") for b in ("em", "um", "ora", "iti", "ande", "osse")]
    text = lambda n: "\n".join(" ".join(r.choice(word) + str(r.randint(0, 40)) for _ in range(n // 4)) for _ in range(4))
    docs = [[i, text(r.choice([40, 120, 400])), "en", f"s{i % 3}" if i % 10 else None] for i in range(300)]
    toxic = set(range(0, 300, 4))
    for i in toxic:
        docs[i][1] = " ".join(r.choice(["vile", "foul", "rotten"]) if r.random() < 0.2 else w for w in docs[i][1].split(" "))
    docs[51][1] = docs[1][1]  # a copy
    near = docs[2][1].split(" ")
    near[3] = "changed"
    docs[53][1] = " ".join(near)
    items = [(k, " ".join(r.choice(word) + "zz" + str(r.randint(0, 99)) for _ in range(30)) + ".") for k in range(20)]
    docs[57][1] += "\n" + items[4][1]
    shared = " ".join(f"common{c}" for c in "abcdefgh")
    for i in (61, 62, 63):
        docs[i][1] += "\n" + shared
    docs += [[900, None, None, None], [901, "", "en", "s0"]]
    rows = [(*d, len(d[1] or "")) for d in docs]
    folder = str(tmp_path)
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    spark.createDataFrame([(i, 1, int(i in toxic)) for i in range(300)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return folder, toxic, shared


def test_stages_one_by_one(spark, tmp_path):
    folder, toxic, shared = corpus(tmp_path, spark)
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        stage(spark, docs, folder).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        assert docs.columns == columns
        kept[name] = {r.doc_id: r.text for r in docs.collect()}
    assert len(toxic & set(kept["toxicity"])) <= 0.1 * len(toxic) and set(range(300)) - toxic <= set(kept["toxicity"])
    assert {900, 901} <= set(kept["toxicity"])
    assert set(kept["line_dedup"]) == set(kept["toxicity"])
    assert [shared in kept["line_dedup"][i] for i in (61, 62, 63)] == [True, False, False]
    # line removal took the copies' text already, so near duplicates are planted again for the next stage
    assert set(kept["line_dedup"]) - set(kept["near_dedup"]) <= {51, 53}
    assert set(kept["near_dedup"]) - set(kept["decontamination"]) == {57}
    mixed = corpus_pipeline.STAGES[-1][1](spark, docs, folder).collect()
    total = sum(len((t or "").split()) for t in kept["decontamination"].values())
    assert abs(sum(r.words for r in mixed) - 1.5 * total) <= 4
    for r in mixed:
        full = kept["decontamination"][r.doc_id].split()
        assert r.text.split() == full[: r.words] and len(r.text.split()) == r.words


def test_near_duplicates_stage(spark, tmp_path):
    folder, *_ = corpus(tmp_path, spark)
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    left = {r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, docs, folder).collect()}
    assert {r.doc_id for r in docs.collect()} - left == {51, 53}


def test_run_and_registered_queries(spark, tmp_path):
    folder, *_ = corpus(tmp_path, spark)
    known = entry.queries()
    assert {n.split("_")[0] for n in known if n.startswith("op")} == {f"op{i}" for i in range(1, 11)} and "pipeline" in known
    assert known["pipeline"](spark, folder).count() > 100
    n = 302
    for name in [n for n in known if n.startswith("op")]:
        got = known[name](spark, folder)
        assert "doc_id" in got.columns and got.count() == n, name
