"""The engine: worked numbers, invariants, brute force, streaming against batch, plans."""

import math
import os
import random
from dataclasses import replace

import pytest
from conftest import SF
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.functions import measures as fn
from tagsurge.operators import measures as m
from tagsurge.operators.burst import bursty_tags, detect_bursts
from tagsurge.operators.detect import detect_brute, detect_emergent, scored_pairs
from tagsurge.operators.graph import components, components_by_rounds, ranked_components, union_find
from tagsurge.operators.pairs import pair_stats
from tagsurge.operators.topics import detect_emergent_sets, diversify
from tagsurge.operators.windows import tag_stats, window_sizes
from tagsurge.sources.streams import events_stream, planted_hot, planted_stream

CFG = DetectorConfig(window=86_400, min_docs=1, decay=0.38, k=20)


def frame(spark, rows):
    return spark.createDataFrame(rows, "doc bigint, sec bigint, tags array<string>").select("doc", F.timestamp_seconds("sec").alias("ts"), "tags")


@pytest.fixture(scope="module")
def events(spark):
    return events_stream(spark, SF).persist()


def rows(df, *cols):
    return sorted(tuple(round(x, 9) if isinstance(x, float) else x for x in r) for r in (df.select(*cols) if cols else df).collect())


def test_worked_numbers(spark):
    one = spark.range(1).select(*[F.lit(x).alias(c) for c, x in {"n12": 2, "c1": 4, "c2": 3, "n": 10}.items()])
    got = one.select(*[fn.correlation(F.col("n12"), F.col("c1"), F.col("c2"), F.col("n"), k) for k in ("jaccard", "support", "product")]).first()
    assert [round(x, 9) for x in got] == [0.4, 0.2, 0.08]
    cfg = DetectorConfig(rho=3, alpha=0.5)
    assert sum(v * w for v, w in zip([3, 2, 1], cfg.weights(), strict=True)) == 2.25
    raw = spark.range(1).select(fn.raw_score(F.lit(0.5), F.lit(0.1), F.lit(10))).first()[0]
    assert round(raw, 6) == 0.217147
    assert [round(x, 6) for x in DetectorConfig(decay=0.38).damping()[:3]] == [1.0, 0.683861, 0.467666]
    assert round(fn.half_life(0.38), 3) == 1.824 and round(fn.half_life(0.2), 3) == 3.466
    assert [round(fn.overturn_ratio(r, 0.01), 6) for r in (1.010, 1.100)] == [1.046651, 1.519911]


def test_equals_brute_force(spark, events):
    for cfg in (CFG, replace(CFG, seed_percent=20), replace(CFG, window=2 * 86_400, slide=86_400, min_docs=3)):
        assert rows(detect_emergent(events, cfg)) == rows(detect_brute(events, cfg))


def test_frames_equal_the_stateful_loop(spark):
    rng = random.Random(1)
    data, doc = [], 0
    for e in range(14):
        for _ in range(rng.randrange(12)):
            doc += 1
            data.append((doc, e * 86_400 + 5, rng.sample("abcd", rng.randrange(1, 4))))
    tagged = frame(spark, data)
    for rho in (1, 2, 4):
        cfg = replace(CFG, rho=rho)
        stats = {(r.e, r.t1, r.t2): (r.corr, r.pop, r.n) for r in pair_stats(tagged, cfg).collect()}
        evals = [r.e for r in window_sizes(tagged, cfg).collect()]
        stored, want = {}, []
        for e in range(min(evals), max(evals) + 1):
            now = {k[1:]: v for k, v in stats.items() if k[0] == e}
            for key in set(stored) | set(now):
                corr, raws, missed = stored.get(key, ([0.0] * rho, [0.0] * rho, 0))
                v, pop, n = now.get(key, (0.0, 0.0, 1))
                pred = sum(x * w for x, w in zip(corr, cfg.weights(), strict=True))
                raw = (v - pred) / v / abs(math.log(1 - 1 / (2 * n) if pop >= 1 else pop)) if v > pred and v > 0 else 0.0
                stored[key] = ([v, *corr][:rho], [raw, *raws][: rho + 1], 0 if key in now else missed + 1)
                score = max(x * d for x, d in zip([raw, *raws][: rho + 1], cfg.damping(), strict=False))
                if stored[key][2] < rho:
                    want.append((e, *key, round(score, 9)))
            stored = {k: v for k, v in stored.items() if v[2] < rho}
        assert rows(scored_pairs(tagged, cfg), "e", "t1", "t2", "score") == sorted(want)


def test_order_and_repeated_tags_change_nothing(spark, events):
    shuffled = events.withColumn("tags", F.concat(F.reverse("tags"), "tags", F.array(F.lit(None).cast("string")))).orderBy(F.xxhash64("doc")).repartition(7)
    assert rows(detect_emergent(shuffled, CFG)) == rows(detect_emergent(events, CFG))


def test_awkward_inputs(spark):
    empty = frame(spark, []).limit(0)
    assert detect_emergent(empty, CFG).count() == 0 and detect_bursts(empty, CFG).count() == 0
    odd = frame(spark, [(1, 5, []), (2, 6, None), (3, 7, ["a"]), (4, 8, ["a", "b"]), (5, 9, ["a", "b"]), (6, 9 * 86_400, ["é", "a"])])
    found = detect_emergent(odd, CFG).collect()
    assert {(r.t1, r.t2) for r in found} == {("a", "b")}
    whole = frame(spark, [(k, 5, ["a", "b"]) for k in range(4)])
    assert detect_emergent(whole, CFG).first().score == pytest.approx(1 / abs(math.log(1 - 1 / 8)))
    with pytest.raises(ValueError):
        DetectorConfig(alpha=0)


def test_planted_events_found_and_popular_tags_not(spark):
    onset, events = 19_738, events_stream(spark, "/root/testdata/sf0.01")
    cfg = replace(CFG, min_docs=2)
    found = detect_emergent(planted_stream(events, onset), cfg).where("t1 = 'evt_a' and t2 = 'evt_b'").orderBy("e").collect()
    assert found[0].e == onset and found[0].rank == 1
    peak = detect_emergent(planted_hot(events, onset), cfg).where(f"e = {onset} and t1 = 'calm' and t2 = 'hot'")
    assert peak.count() == 0


def test_groups_and_components(spark):
    edges = [(1, "a", "b"), (1, "b", "c"), (1, "d", "e"), (2, "a", "d")]
    nodes = spark.createDataFrame([(1, x) for x in "abcdef"] + [(2, x) for x in "ad"], "e bigint, node string")
    links = spark.createDataFrame(edges, "e bigint, src string, dst string")
    want = sorted([(1, "a", "a"), (1, "b", "a"), (1, "c", "a"), (1, "d", "d"), (1, "e", "d"), (1, "f", "f"), (2, "a", "a"), (2, "d", "a")])
    assert rows(components(nodes, links)) == want == rows(components_by_rounds(nodes, links)) == rows(components(nodes, links, edges_a_task=0))
    rng = random.Random(5)
    pairs = [(e, *sorted(rng.sample(range(1, 13), 2))) for e in range(30) for _ in range(rng.randrange(9))]
    ranks = spark.createDataFrame([(e, k) for e in range(30) for k in range(1, 13)], "e bigint, node int")
    chosen = spark.createDataFrame(pairs, "e bigint, src int, dst int")
    assert rows(ranked_components(ranks, chosen)) == rows(components(ranks, chosen))
    assert union_find(["x"], [("a", "b")]) == {"x": "x", "a": "a", "b": "a"}
    chain = frame(spark, [(k, 5, t) for k, t in enumerate([["a", "b"]] * 3 + [["b", "c"]] * 3)])
    event = detect_bursts(chain, CFG).first()
    assert event.tags == "a,b,c" and event["pop"] == 0 and event.score == 0


def test_diversify_thresholds(spark):
    docs = [(k, 5, ["a", "b", "c"] if k < 4 else ["a", "b"]) for k in range(5)]
    tagged = frame(spark, docs)
    ranking = detect_emergent(tagged, CFG)
    merged = diversify(ranking, tagged, CFG, 80).collect()
    assert [r.tags for r in merged] == ["a,b,c"]
    assert diversify(ranking, tagged, CFG, 101).count() == ranking.count()
    assert len(diversify(ranking, tagged, CFG, 81).collect()) == 2


def test_larger_sets(spark, events):
    tagged = frame(spark, [(k, (k // 6) * 86_400, ["a", "b", "c", "d"] if k % 2 else ["a", "b", "c"]) for k in range(24)])
    three = detect_emergent_sets(tagged, CFG, 3)
    four = detect_emergent_sets(tagged, CFG, 4)
    assert {(r.t1, r.t2, r.t3) for r in three.where("e = 0").collect()} == {("a", "b", "c"), ("a", "b", "d"), ("a", "c", "d"), ("b", "c", "d")}
    first = four.where("e = 0").first()
    assert (first.n12, round(first["corr"], 9)) == (3, round(3 / 6 * 3 / 6, 9))


def test_sets_are_counted_without_a_row_a_document(spark):
    from tagsurge.operators.topics import counted_sets, scored_sets, weighted_documents

    data = [(k, (k // 40) * 86_400, [*"abcd", None, "a"] if k % 2 else ["c", "b", "a"]) for k in range(80)] + [(90, 5, None), (91, 6, [])]
    docs = weighted_documents(frame(spark, data), CFG)
    assert rows(docs, "e", "m") == [(0, 2), (0, 20), (0, 20), (1, 20), (1, 20)]
    assert rows(scored_sets(frame(spark, data), CFG, 4).where("e < 2"), "e", "t1", "t4", "n12", "n") == [(0, "a", "d", 20, 42), (1, "a", "d", 20, 40)]
    # Sets are made and counted in the task of their first tag.
    tags = docs.select("e", "doc", F.explode("tags").alias("tag"), "m")
    plan = counted_sets(tags, tags.select("e", "tag").distinct(), 3, 1)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(e" in plan and "REPARTITION_BY_COL" in plan and not any("t3" in line and "hashpartitioning" in line for line in plan.splitlines())


def test_seeds_by_cut_equal_ranked_seeds(spark, events):
    from tagsurge.operators.seeds import choose_seeds

    stats = tag_stats(events, CFG)
    for mode in ("popularity", "volatility"):
        for size in ({"seed_percent": 10}, {"seed_percent": 35}, {"seed_percent": 99}, {"seed_count": 1}, {"seed_count": 7}, {"seed_count": 10_000}, {"seed_count": 0}):
            cfg = replace(CFG, seed_mode=mode, **size)
            cut, ranked = (choose_seeds(stats, cfg, stats, ranked=r) for r in (False, True))
            assert rows(cut, "e", "tag", "c", "is_seed") == rows(ranked, "e", "tag", "c", "is_seed")


def test_pairs_of_seeds_only(spark):
    from tagsurge.operators.pairs import seed_pairs

    alive = spark.createDataFrame([(1, d, t, ord(t), t in "bd") for d, tags in ((1, "abcd"), (2, "ac"), (3, "b")) for t in tags], "e bigint, doc bigint, tag string, c bigint, is_seed boolean")
    assert rows(seed_pairs(alive, "e")) == sorted((1, a, b, ord(a), ord(b)) for a, b in ("ab", "ad", "bc", "bd", "cd"))


def test_phases_equal_the_batch_and_do_more_with_more_seeds(spark):
    from tagsurge.operators.pairs import seed_pairs
    from tagsurge.operators.phases import Phases, run_log
    from tagsurge.operators.seeds import choose_seeds
    from tagsurge.operators.windows import doc_tags, qualify_tags
    from tagsurge.sources.streams import documents_stream

    tagged = documents_stream(spark, "/root/testdata/sf0.001")
    cfg = replace(CFG, window=7200, min_docs=2)
    phases = Phases(tagged, cfg)
    last = max(phases.sizes)
    for percent, rho in ((100, 4), (20, 2)):
        whole = replace(cfg, seed_percent=percent, rho=rho)
        batch = diversify(detect_emergent(tagged, whole), tagged, whole).where(F.col("e") == last)
        assert rows(phases.run(last, percent, rho)) == rows(batch) != []
    batch = detect_bursts(tagged, cfg).where(F.col("e") == last)
    assert rows(phases.run(last, None, 4), "rank", "tags", "score") == rows(batch, "rank", "tags", "score")
    log = run_log(tagged, cfg, (10, 100, None), (2,), 2).collect()
    assert {r.variant for r in log} == {"psd10", "psd100", "bg"} and len({r.seconds for r in log}) == len(log) and min(r.seconds for r in log) > 0
    # What a phase does grows with the share of seeds: the pairs it makes. Seconds say so too, but tests share their machine.
    made = []
    for percent in (10, 40, 100):
        marked = choose_seeds(qualify_tags(phases.stats, 2), replace(phases.flat, seed_percent=percent))
        alive = doc_tags(phases.docs, phases.flat).withColumnRenamed("pane", "e").join(marked.select("e", "tag", "c", "is_seed"), ["e", "tag"])
        made.append(seed_pairs(alive, "e").count())
    assert made[0] < made[1] < made[2] and made[0] < 0.6 * made[2]
    table = spark.createDataFrame([tuple(r) for r in log], "variant string, rho int, e bigint, n_tags bigint, n_docs bigint, seconds double")
    assert set(m.runtime_by_bucket(table, "n_tags", 10_000_000).columns) == {"bucket", "bg", "psd10", "psd100"}


def test_phases_write_few_files_and_only_pairs_in_reach(spark):
    from tagsurge.operators.phases import Phases

    tagged = frame(spark, [(k, (k // 6) * 86_400, ["a", "b", "c", "d"][: 2 + k % 3]) for k in range(240)])
    phases = Phases(tagged, CFG)
    # A folder an evaluation held a file of every task.
    assert all(len(df.inputFiles()) <= 4 for df in (phases.docs, phases.stats))
    phases.prepare([20, 30], [20, 100], 2)
    for e, percent in ((20, 20), (30, 100)):
        whole = pair_stats(tagged, replace(CFG, seed_percent=percent)).where(F.col("e").between(e - 4, e - 1))
        held = phases._pairs[e, percent, 2]
        assert rows(held.where(F.col("e").between(e - 4, e - 1)), "e", "t1", "t2", "n12") == rows(whole, "e", "t1", "t2", "n12") != []
        assert rows(held.select("e").distinct()) == [(e,) for e in (*range(16, 20), *range(26, 30))]


def test_sampled_randomisation_agrees_with_the_exact_one(spark):
    d = spark.createDataFrame([("j", k, x) for k, x in enumerate([0.1, 0.25, -0.05, 0.3, 0.0, 0.15, -0.1, 0.2])], "judge string, e bigint, d double")
    found = m.fisher_agreement(d, 50_000).first()
    assert found.n == 8 and found.close
    signs = [sum(x if k >> i & 1 else -x for i, x in enumerate([0.1, 0.25, -0.05, 0.3, 0.0, 0.15, -0.1, 0.2])) for k in range(256)]
    assert found.exact == sum(abs(s) >= 0.85 - 1e-9 for s in signs) / 256
    assert m.fisher(d.limit(0)).first().p is None
    p = m.t_p_values(spark.createDataFrame([(5, 4.242641, 4)], "n bigint, t double, df bigint")).first().p
    assert round(p, 5) == 0.01324
    judged = spark.createDataFrame([(s, "j", e, k, int(k <= e if s == "a" else k == 3)) for s in "ab" for e in (1, 2) for k in (1, 2, 3)], "system string, judge string, e bigint, rank int, relevant int")
    ndcg = {r.e: r.d for r in m.paired_differences(judged, "a", "b", 20, "ndcg").collect()}
    assert all(abs(ndcg[e] - 0.5) < 1e-9 for e in (1, 2))


def test_measures(spark):
    judged = spark.createDataFrame([("s", "j", 1, k, r) for k, r in ((1, 1), (2, 0), (3, 1))], "system string, judge string, e bigint, rank int, relevant int")
    assert [round(x[0], 3) for x in m.precision_at(judged, 3).orderBy("k").select("precision").collect()] == [1.0, 0.5, 0.667]
    assert round(m.ndcg_at(judged, 3).where("k = 3").first().ndcg, 6) == 0.919721
    d = spark.createDataFrame([("j", k, float(k)) for k in range(1, 6)], "judge string, e bigint, d double")
    t = m.paired_t(d).first()
    assert round(t.t, 6) == 4.242641 and t.df == 4 and round(m.t_p_value(t.t, 4), 5) == 0.01324
    assert m.fisher(d.where("e <= 3")).first().p == 0.25
    assert abs(m.fisher(d, exact_up_to=0, permutations=20_000).first().p - 2 / 32) < 0.01
    ranks = [spark.createDataFrame([(1, a, b) for a, b in x], "e bigint, t1 string, t2 string") for x in (["ab", "ef", "xy", "zz"], ["ab", "cd", "ef", "gh"])]
    assert m.relative_accuracy(*ranks, ["t1", "t2"]).first().accuracy == 0.5
    series = spark.createDataFrame([(e, "t", round(10**6 * math.exp(-0.38 * e))) for e in range(5)], "e bigint, tag string, c bigint")
    assert abs(m.fit_decay(series, 5, 4).first().decay - 0.38) < 1e-4


def test_damping_and_overturns_of_a_table(spark):
    sizes = spark.createDataFrame([(3, 10), (5, 4)], "e bigint, n bigint")
    assert rows(m.damped_evaluations(sizes, (0.5,)), "e", "distance", "damped", "half_life") == [(3, 2, round(10 * math.exp(-1), 9), round(math.log(2) / 0.5, 9)), (5, 0, 4.0, round(math.log(2) / 0.5, 9))]
    scored = spark.createDataFrame([(1, "a", "b", 0.55, 0.01), (1, "a", "c", 0.5, 0.02), (1, "a", "d", 0.0, 0.5), (2, "a", "b", 0.1, 0.1)], "e bigint, t1 string, t2 string, err double, pop double")
    assert rows(m.overturns(scored)) == [(1, "a", "c", 1.1, round(fn.overturn_ratio(1.1, 0.01), 9), 1.1)]


def test_damping_and_overturn_queries_read_their_table(spark):
    import __spark_entry__ as entry

    for name in ("damping_table", "overturn_ratio"):
        assert "events.parquet" in " ".join(entry.queries()[name](spark, SF).inputFiles())


def test_counters_follow_the_seed_share(spark, events):
    parts = [{r.e: r for r in m.pair_counters(events, replace(CFG, seed_percent=p)).collect()} for p in (10, 40, 100)]
    for e in parts[0]:
        a, b, c = (p[e] for p in parts)
        assert a.initial_pairs <= b.initial_pairs <= c.initial_pairs and a.new_related <= b.new_related <= c.new_related <= c.initial_pairs
    assert sum(r.old_related for r in m.pair_counters(events, CFG, "bg").collect()) == 0
    old = [sum(r.old_related for r in m.pair_counters(events, replace(CFG, rho=r)).collect()) for r in (2, 4)]
    assert old[0] <= old[1]


def sliced(spark, folder):
    """Events as one file a day, in order, with increasing times."""
    table = spark.read.parquet(f"{SF}/events.parquet").orderBy("ts").toPandas()
    table["ts"] = table["ts"].astype("datetime64[us]")
    os.makedirs(folder)
    for k, (_, part) in enumerate(table.groupby(table.ts.dt.date)):
        part.to_parquet(f"{folder}/d{k:03}.parquet", index=False)
        os.utime(f"{folder}/d{k:03}.parquet", (10**9 + k, 10**9 + k))


def test_stream_equals_batch_on_closed_windows(spark, tmp_path):
    from tagsurge.sources.streams import event_tags
    from tagsurge.streaming.live import EVENT_SCHEMA, replay, run_live, tag_histories

    sliced(spark, f"{tmp_path}/in")
    stream = lambda: replay(spark, f"{tmp_path}/in", EVENT_SCHEMA, 10).select(F.col("event_id").alias("doc"), F.col("ts").cast("timestamp").alias("ts"), F.array_compact(F.array(*event_tags())).alias("tags"))
    changes = []
    query = run_live(stream(), CFG, f"{tmp_path}/out", f"{tmp_path}/cp", on_change=lambda e, new, gone: changes.append((e, rows(new), rows(gone))))
    query.awaitTermination()
    got = spark.read.parquet(f"{tmp_path}/out/rankings")
    last = got.agg(F.max("e")).first()[0]
    batch = detect_emergent(events_stream(spark, SF), CFG)
    assert last == batch.agg(F.max("e")).first()[0] - 1
    cols = ("e", "rank", "t1", "t2", "n12", "score")
    assert rows(got.select(*cols)) == rows(batch.where(F.col("e") <= last).select(*cols))
    # Every evaluation is pushed once, in order, with what differs from the one before.
    topics = {}
    for e, t1, t2 in rows(batch, "e", "t1", "t2"):
        topics.setdefault(e, set()).add((t1, t2))
    first = min(topics)
    assert [c[0] for c in changes] == list(range(first, last + 1))
    for e, new, gone in changes:
        now, before = topics.get(e, set()), topics.get(e - 1, set())
        assert (set(new), set(gone)) == (now - before, before - now)
    again = run_live(stream(), CFG, f"{tmp_path}/out", f"{tmp_path}/cp")
    again.awaitTermination()
    assert rows(spark.read.parquet(f"{tmp_path}/out/rankings").select(*cols)) == rows(batch.where(F.col("e") <= last).select(*cols))
    with pytest.raises(ValueError):
        run_live(stream(), replace(CFG, history_mode="carried"), f"{tmp_path}/no", f"{tmp_path}/nocp")


def test_sliding_stream_equals_batch(spark, tmp_path):
    from tagsurge.sources.streams import event_tags
    from tagsurge.streaming.live import EVENT_SCHEMA, replay, run_live

    sliced(spark, f"{tmp_path}/in")
    stream = replay(spark, f"{tmp_path}/in", EVENT_SCHEMA, 10).select(F.col("event_id").alias("doc"), F.col("ts").cast("timestamp").alias("ts"), F.array_compact(F.array(*event_tags())).alias("tags"))
    cfg = replace(CFG, window=2 * 86_400, slide=86_400, min_docs=3)
    run_live(stream, cfg, f"{tmp_path}/out", f"{tmp_path}/cp").awaitTermination()
    got = spark.read.parquet(f"{tmp_path}/out/rankings")
    last = got.agg(F.max("e")).first()[0]
    cols = ("e", "rank", "t1", "t2", "n12", "score")
    assert rows(got.select(*cols)) == rows(detect_emergent(events_stream(spark, SF), cfg).where(F.col("e") <= last).select(*cols)) != []


def batches(spark, folder, schema, *parts):
    """A stream of the given parts, a file and a batch each."""
    os.makedirs(folder, exist_ok=True)
    for k, part in enumerate(parts):
        table = spark.createDataFrame(part, schema).toPandas()
        for c in table.columns:
            if str(table[c].dtype).startswith("datetime"):
                table[c] = table[c].astype("datetime64[us]").dt.tz_localize("UTC")
        table.to_parquet(f"{folder}/p{k:03}.parquet", index=False)
        os.utime(f"{folder}/p{k:03}.parquet", (10**9 + k, 10**9 + k))
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)


def at(seconds):
    import datetime

    return datetime.datetime(2024, 1, 1) + datetime.timedelta(seconds=seconds)


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    from tagsurge.streaming.live import current_tags, late_rows, to_memory

    parts = [[(1, at(0), ["a"]), (2, at(100), ["a"])], [(3, at(4000), ["b"])], [(7, at(4050), ["b"])], [(4, at(50), ["a", "c"]), (5, at(4100), ["b"])], [(6, at(9000), ["z"])]]
    cfg = replace(CFG, window=600)
    stream = lambda name: current_tags(batches(spark, f"{tmp_path}/{name}", "doc bigint, ts timestamp, tags array<string>", *parts), cfg, "0 seconds").withColumn("e", F.col("e") - 2_840_112)
    closed = to_memory(stream("append"), "closed_tags", "append")
    closed.awaitTermination()
    assert rows(spark.table("closed_tags")) == [(0, "a", 2), (6, "b", 3)] and late_rows(closed) == 2
    to_memory(stream("update"), "open_tags", "update").awaitTermination()
    assert rows(spark.table("open_tags").groupBy("e", "tag").agg(F.max("c"))) == [(0, "a", 2), (6, "b", 3), (15, "z", 1)]
    to_memory(stream("complete"), "all_tags", "complete").awaitTermination()
    assert rows(spark.table("all_tags").groupBy("e", "tag").agg(F.max("c"))) == [(0, "a", 3), (0, "c", 1), (6, "b", 3), (15, "z", 1)]


def test_streams_join_static_tables_and_each_other(spark, tmp_path):
    from tagsurge.operators.tagging import tag_entities
    from tagsurge.streaming.live import join_judgements, stream_entities, stream_unblocked, to_memory

    texts = [[(1, at(0), "The Red Sea is wide"), (2, at(5), None)], [(3, at(10), "red sea, Red sea and sky")]]
    names = spark.createDataFrame([("red sea",), ("sky",), ("nothing",)], "phrase string")
    to_memory(stream_entities(batches(spark, f"{tmp_path}/t", "doc bigint, ts timestamp, text string", *texts), names, 2), "entities", "append").awaitTermination()
    batch = tag_entities(spark.createDataFrame([r for p in texts for r in p], "doc bigint, ts timestamp, text string"), names, 2).select("doc", F.explode("tags").alias("tag"))
    assert rows(spark.table("entities"), "doc", "tag") == rows(batch) == [(1, "red sea"), (3, "red sea"), (3, "sky")]
    tags = batches(spark, f"{tmp_path}/b", "doc bigint, ts timestamp, tags array<string>", [(1, at(0), ["a", "x", None])])
    to_memory(stream_unblocked(tags, spark.createDataFrame([("x",)], "tag string")), "unblocked", "append").awaitTermination()
    assert rows(spark.table("unblocked"), "doc", "tag") == [(1, "a")]
    ranked = [[(1, 1, "a", "b", at(0)), (1, 2, "a", "c", at(0))], [(2, 1, "b", "c", at(3600))]]
    judged = [[("j", 1, 1, 1, at(60)), ("j", 1, 2, 0, at(3601)), ("k", 2, 1, 1, at(3700))], [("k", 1, 1, 0, at(1800)), ("j", 2, 9, 1, at(3800))]]
    topics = batches(spark, f"{tmp_path}/r", "e bigint, rank int, t1 string, t2 string, closes timestamp", *ranked)
    marks = batches(spark, f"{tmp_path}/j", "judge string, e bigint, rank int, relevant int, at timestamp", *judged)
    to_memory(join_judgements(topics, marks, "1 HOUR", "2 hours"), "judgements", "append").awaitTermination()
    assert rows(spark.table("judgements"), "judge", "e", "rank", "t1", "t2") == [("j", 1, 1, "a", "b"), ("k", 1, 1, "a", "b"), ("k", 2, 1, "b", "c")]


def test_demo_sources(spark):
    from tagsurge.sources.files import rate_source, socket_source

    demo = rate_source(spark, 200)
    query = demo.writeStream.format("memory").queryName("rates").outputMode("append").start()
    try:
        for _ in range(60):
            query.processAllAvailable()
            if spark.table("rates").count():
                break
            query.awaitTermination(0.5)
    finally:
        query.stop()
    assert {len(r.tags) for r in spark.table("rates").limit(5).collect()} == {2}
    lines = socket_source(spark, "localhost", 9)
    assert lines.isStreaming and lines.columns == ["doc", "ts", "tags"]


def test_keyed_histories_equal_the_batch_and_forget(spark, tmp_path):
    from tagsurge.streaming.live import tag_histories, to_memory

    step, rho = 600, 2
    cfg = replace(CFG, window=step, min_docs=0, rho=rho)
    there = {"a": [0, 1, 4, 5], "b": [0, 1, 2, 3, 4, 5], "c": [3]}
    parts = [[(100 * e + k, at(e * step + 10 * k), [t]) for k, t in enumerate(t for t, es in there.items() if e in es for _ in range(1 + e))] for e in range(6)]
    stream = batches(spark, f"{tmp_path}/in", "doc bigint, ts timestamp, tags array<string>", *parts, [(999, at(20 * step), ["end"])], [(1000, at(40 * step), ["end"])])
    query = to_memory(tag_histories(stream, cfg), "histories", "append", f"{tmp_path}/cp")
    query.awaitTermination()
    flat = spark.createDataFrame([r for p in parts for r in p], "doc bigint, ts timestamp, tags array<string>")
    batch = bursty_tags(tag_stats(flat, cfg), window_sizes(flat, cfg), cfg)
    assert rows(spark.table("histories").where("tag <> 'end'"), "tag", "e", "freq", "pred") == rows(batch, "tag", "e", "freq", "pred")
    held = query.recentProgress[-1]["stateOperators"]
    assert min(int(op["numRowsTotal"]) for op in held) <= 2


def test_plan_prunes_and_limits(spark):
    plan = detect_emergent(events_stream(spark, SF), replace(CFG, seed_count=5))._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan and "flatten" not in plan
    merged = diversify(detect_emergent(events_stream(spark, SF), CFG), events_stream(spark, SF), CFG)._jdf.queryExecution().toString()
    assert "Pandas" not in merged and "CartesianProduct" not in merged
    scan = spark.read.parquet(f"{SF}/events.parquet").where("user_id = 3").select("event_id")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(user_id), EqualTo(user_id,3)]" in scan and "props" not in scan.split("ReadSchema")[-1]


def test_every_query_has_a_name_and_sql_fits():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry._engine()[0]) > 120
