import random
from datetime import datetime, timedelta

import brute_match as bm
from pyspark.sql import functions as F

from kdiff.operators import search
from kdiff.sources import corpus as co
from kdiff.sources.reads import simulate_reads
from kdiff.streaming import motif


def test_chunks_cover_each_end_once(spark):
    rng = random.Random(1)
    docs = [(i, "".join(rng.choice("ab") for _ in range(n))) for i, n in enumerate([1, 7, 8, 9, 16, 33])] + [(9, None), (10, "")]
    texts = dict(docs)
    seen = {}
    for r in co.chunks(spark.createDataFrame(docs, "doc_id long, seq string"), 8, 3).collect():
        assert r.text == texts[r.doc_id][r.base : r.base + len(r.text)] and r.base == max(0, r.own - 3)
        for end in range(r.own, r.base + len(r.text)):
            seen[r.doc_id, end] = seen.get((r.doc_id, end), 0) + 1
    assert seen == {(i, e): 1 for i, t in docs if t for e in range(len(t))}


def test_files(spark, tmp_path):
    (tmp_path / "a.fa").write_text(">one first\nACGT\nAC\n>two\nGGG\n")
    got = {r.name: r.seq for r in co.read_fasta(spark, str(tmp_path / "a.fa")).collect()}
    assert got == {"one first": "acgtac", "two": "ggg"}
    (tmp_path / "l.txt").write_text("Ab c\nzz\n")
    assert {r.seq for r in co.read_lines(spark, str(tmp_path / "l.txt"), "fold27").collect()} == {"ab c", "zz"}
    rows = spark.createDataFrame([(1, "acg"), (2, "ttt")], "i int, s string")
    for fmt in ("parquet", "json", "csv"):
        co.write(rows, str(tmp_path / fmt), fmt)
        source = co.read_table(spark, str(tmp_path / fmt), fmt, "_c0" if fmt == "csv" else "i", "_c1" if fmt == "csv" else "s")
        assert sorted(map(tuple, source.collect())) == [(1, "acg"), (2, "ttt")]
    co.write(rows, "", "noop")
    co.write(rows, str(tmp_path / "by"), partition_by=("i",))
    assert (tmp_path / "by" / "i=1").exists()


def test_fasta_records_over_many_splits(spark, tmp_path):
    rng = random.Random(3)
    records = {f"r{i}": "".join(rng.choice("ACGT") for _ in range(n)) for i, n in enumerate([5, 3000, 0, 700, 1])}
    (tmp_path / "a.fa").write_text("junk\n" + "".join(f">{k}\n" + "".join(v[a : a + 61] + "\n" for a in range(0, len(v), 61)) for k, v in records.items()))
    (tmp_path / "b.fa").write_text(">long\n" + records["r1"][::-1])
    records["long"] = records["r1"][::-1]
    old = {k: spark.conf.get(k) for k in ("spark.sql.files.maxPartitionBytes", "spark.sql.files.openCostInBytes")}
    try:
        spark.conf.set("spark.sql.files.maxPartitionBytes", "300")
        spark.conf.set("spark.sql.files.openCostInBytes", "1")
        cut = co.read_fasta_stretches(spark, str(tmp_path), most=200, overlap=150)
        rows = cut.collect()
        assert cut.rdd.getNumPartitions() >= 1 and len(rows) > 15
        found = search.search_online(cut, spark.createDataFrame([(1, records["r1"][1000:1060].lower())], "pattern_id long, x string"), 2, "exact_pieces").collect()
        index = search.build_index(cut, overlap=150)
        again = search.tree_search(index, spark.createDataFrame([(1, records["r1"][1000:1060].lower())], "pattern_id long, x string"), 2).collect()
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    built = {}
    for r in sorted(rows, key=lambda r: r.own):
        whole = records[r.name].lower()
        assert r.text == whole[r.base : r.base + len(r.text)] and (r.base == 0 or r.own - r.base == 150)
        built[r.name] = built.get(r.name, "") + r.text[r.own - r.base :]
    assert built == {k: v.lower() for k, v in records.items() if v}
    assert sorted(map(tuple, found)) == sorted(map(tuple, again))
    assert {(r.start, r.end, r.distance) for r in found} >= {(1001, 1058, 2), (1003, 1060, 2)}


def test_filters_reach_the_scan(spark, tmp_path, capsys):
    spark.createDataFrame([(1, "ab", "en", 9)], "doc_id long, text string, lang string, other int").write.parquet(f"{tmp_path}/documents.parquet")
    co.load(spark, str(tmp_path), "doc27", where=F.col("lang") == "en").explain()
    plan = capsys.readouterr().out
    assert "EqualTo(lang,en)" in plan and "other" not in plan


def test_reads_are_within_their_errors(spark):
    rng = random.Random(3)
    docs = [(i, "".join(rng.choice("acgt") for _ in range(80))) for i in range(30)] + [(50, "acg")]
    frame = spark.createDataFrame(docs, "doc_id long, seq string")
    for errors in (0, 3, 12):
        rows = simulate_reads(frame, 20, 40, errors, seed=errors).collect()
        assert len(rows) == 20
        for r in rows:
            assert bm.distance(r.x, dict(docs)[r.doc_id][r.start - 1 : r.start + 39]) <= errors
    assert simulate_reads(frame, 20, 40, 3).collect() == simulate_reads(frame.repartition(7), 20, 40, 3).collect()


def test_stream_equals_batch_and_counts_late_symbols(spark, tmp_path):
    rng = random.Random(4)
    start, rows = datetime(2024, 1, 1), []
    for i in range(240):
        rows.append((i, start + timedelta(minutes=10 * i), i % 3, rng.choice(["click", "error", "purchase", "signup", "view"])))
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    for part in range(3):  # three micro-batches in order of time, then one late event
        spark.createDataFrame(rows[80 * part : 80 * part + 80], schema).coalesce(1).write.parquet(f"{tmp_path}/in/{part}")
    base, source = str(tmp_path), spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    frame = motif.motif_hits(source, [(1, "cepvs"), (2, "vvc")], 1)
    motif.run_to_table(frame, f"{base}/out", f"{base}/cp")
    spark.createDataFrame([(999, start, 0, "click")], schema).coalesce(1).write.parquet(f"{tmp_path}/in/late")
    motif.run_to_table(motif.motif_hits(source, [(1, "cepvs"), (2, "vvc")], 1), f"{base}/out", f"{base}/cp")
    out = spark.read.schema(motif.OUTPUT).parquet(f"{base}/out")
    hits = {(r.user_id, r.pattern_id, r.place, r.distance) for r in out.where("pattern_id is not null").collect()}
    want = set()
    for u in range(3):
        text = "".join(e[0] for _, _, user, e in rows if user == u)
        want |= {(u, p, e, d) for p, x in ((1, "cepvs"), (2, "vvc")) for e, d in bm.ends(text, x, 1)}
    assert hits == want
    assert out.where("late is not null").agg(F.sum("late")).first()[0] == 1
    assert motif.hit_windows(out).agg(F.sum("hits")).first()[0] == len(hits)
    assert motif.hit_windows(out, "1 day", "12 hours").agg(F.sum("hits")).first()[0] == 2 * len(hits)
    assert motif.hit_sessions(out).agg(F.sum("hits")).first()[0] == len(hits)
