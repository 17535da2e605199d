"""Chunkers, leap chunking and measures on Spark."""

from dataclasses import replace

import pytest
import reference as ref
from pyspark.sql import functions as F

from leapchunk.operators import likeness as K
from leapchunk.operators import locality as L
from leapchunk.operators import measures as M
from leapchunk.operators import pool as P
from leapchunk.operators import recipes as R
from leapchunk.operators import relational as O
from leapchunk.operators.chunkers import CHUNK_COLUMNS, cdc_chunks, fixed_chunks, ideal_chunks, segmented_cdc_chunks
from leapchunk.functions.kernel import Overlay, SizeList, leap_file
from leapchunk.operators import leap
from leapchunk.operators.leap import chunk_rounds, leap_chunks, learnt, round_bounds, static_leap_chunks
from leapchunk.params import ACCEPT, SMALL, SMALL_WIDE, HintParams
from leapchunk.plans import experiments as X
from leapchunk.plans import planner, workload
from leapchunk.sources import tables as T
from leapchunk.sources.scratch import cut_lineage

ORDER = ["dataset", "lineage", "generation", "file_id", "seq"]
FILES = "dataset string, lineage string, generation int, file_id bigint, content binary, n_bytes bigint"


def cuts(chunks):
    return [(r.lineage, r.generation, r.file_id, r.seq, r.offset, r.length, r.fp) for r in chunks.orderBy(*ORDER).collect()]


@pytest.fixture(scope="module")
def releases(spark, sf):
    return cut_lineage(T.release_files(spark, sf))


def test_schemas_agree(spark, sf):
    files = T.documents_files(spark, sf)
    for c in (fixed_chunks(files), cdc_chunks(files), segmented_cdc_chunks(files), ideal_chunks(files, cdc_chunks(files)), leap_chunks(files)):
        assert tuple(c.columns) == CHUNK_COLUMNS and [t for _, t in c.dtypes] == [t for _, t in cdc_chunks(files).dtypes]


def test_regular_chunks_against_reference(spark, sf):
    files = T.documents_files(spark, sf)
    content = {r.file_id: bytes(r.content) for r in files.collect()}
    got = {}
    for r in cdc_chunks(files, hash="gear").orderBy("file_id", "seq").collect():
        got.setdefault(r.file_id, []).append((r.offset, r.offset + r.length))
    assert all(got.get(i, []) == ref.regular(c, 128, 384, 128, "gear") for i, c in content.items())


@pytest.mark.parametrize("segment", [100, 1000, 1 << 20])
def test_segments_make_the_same_chunks(spark, sf, segment):
    files = T.documents_files(spark, sf)
    assert cuts(segmented_cdc_chunks(files, segment_bytes=segment)) == cuts(cdc_chunks(files))


def test_partitioning_does_not_matter(releases):
    a, b = leap_chunks(releases.repartition(1)), leap_chunks(releases.repartition(7, "file_id", "generation"))
    assert cuts(a) == cuts(b)


@pytest.mark.parametrize("accept", ACCEPT)
def test_snapshot_rounds_equal_lineages_with_a_file_a_generation(releases, accept):
    some = releases.where("generation <= 4")
    assert cuts(leap_chunks(some, accept=accept)) == cuts(leap_chunks(some, accept=accept, exec="snapshot"))


@pytest.mark.parametrize("exec", ["lineage", "snapshot", "shared"])
def test_fingerprint_test_equals_regular(spark, sf, exec):
    files = T.documents_files(spark, sf)
    regular = cuts(cdc_chunks(files))
    assert cuts(leap_chunks(files, accept="FPT", exec=exec)) == regular
    assert cuts(leap_chunks(files, accept="FPT", need_costs=False)) == regular
    assert "MapInArrow" in leap_chunks(files, accept="FPT", need_costs=False)._jdf.queryExecution().executedPlan().toString()


def test_lineages_may_skip_generations(spark, sf):
    files = T.documents_files(spark, sf, by="source").where("generation = 0 OR lineage < 'src3'")
    assert cuts(leap_chunks(files, accept="FPT", exec="snapshot")) == cuts(cdc_chunks(files))


@pytest.mark.parametrize("accept", ["RWT", "MT", "FPT"])
def test_forced_misses_equal_regular(releases, accept):
    c = cut_lineage(leap_chunks(releases, hints=HintParams(force_miss=True), accept=accept))
    assert cuts(c) == cuts(cdc_chunks(releases)) and c.where("slot >= 0").count() == 0 and c.where("offered > 0").count() > 0


def test_store_and_recipes_restore_files(spark, sf, tmp_path):
    files = T.documents_files(spark, sf)
    chunks = cut_lineage(leap_chunks(files, accept="FF"))
    store = R.build_store(files, chunks)
    R.write_store(store, str(tmp_path / "store"))
    store = spark.read.parquet(str(tmp_path / "store"))
    assert store.count() == chunks.select("fp").distinct().count()
    back = {r.file_id: bytes(r.content) for r in R.restore(R.build_recipes(chunks), store).collect()}
    assert back == {r.file_id: bytes(r.content) for r in files.collect() if r.content}


def test_odd_files(spark):
    rows = [("d", "l", 0, i, c, 0) for i, c in enumerate([None, b"", b"x", b"y" * 128, b"y" * 384, b"y" * 385, b"\0" * 1000])]
    files = spark.createDataFrame(rows, FILES)
    for c in (cdc_chunks(files), leap_chunks(files), fixed_chunks(files), segmented_cdc_chunks(files, segment_bytes=64)):
        got = {r.file_id: r.n for r in c.groupBy("file_id").agg(F.sum("length").alias("n")).collect()}
        assert got == {2: 1, 3: 128, 4: 384, 5: 385, 6: 1000}
    none = files.limit(0)
    assert cdc_chunks(none).count() == leap_chunks(none).count() == leap_chunks(none, exec="snapshot").count() == 0


def test_runs_of_duplicates_by_hand(spark):
    flags = [0, 1, 1, 1, 0, 1, 0]
    d = spark.createDataFrame([("d", "l", 0, 1, k, bool(x)) for k, x in enumerate(flags)], "dataset string, lineage string, generation int, file_id bigint, seq int, is_dup boolean")
    lq = L.mark_lq(d)
    assert [r.in_lq for r in lq.orderBy("seq").collect()] == [False, False, True, True, False, False, False]
    p = L.profile(lq).first()
    assert (p.upper, p.lower, p.lower_incl_head, p.isolated) == pytest.approx((400 / 7, 200 / 7, 300 / 7, 200 / 7))
    assert sorted((r.head_seq, r.run_len) for r in L.lq_runs(lq).collect()) == [(1, 2), (5, 0)]
    share = {r.threshold: r.share for r in L.lq_cdf(lq).collect()}
    assert share[1] == share[2] == 0 and share[4] == 1


def test_insert_at_the_front_hurts_fixed_chunks_only(spark, sf):
    base = bytes(workload.base_blocks(spark, sf, 1 << 30, "conversations").first().content)
    files = spark.createDataFrame([("d", "l", g, 0, c, len(c)) for g, c in enumerate([base, b"#" * 100 + base])], FILES)
    fixed, regular = (M.dedup_ratio(c).first().ratio for c in (fixed_chunks(files), cdc_chunks(files)))
    assert fixed < 1.1 and regular > 1.9


def test_hints_of_chunks_agree_with_the_kernel(releases):
    """The relation of hints equals what a lineage's pool holds after its last file."""
    from leapchunk.functions.kernel import leap_file

    one = releases.where("lineage = 'src0'")
    pool = {}
    for r in one.orderBy("generation").collect():
        leap_file(bytes(r.content), pool, SMALL)
    got = {r.fp: [(h["size"], h["last_byte"]) for h in r.hints] for r in P.learn_hints(leap_chunks(one), 2, SMALL.min_size).collect()}
    assert got == {fp.hex(): v.items for fp, v in pool.items() if v.items}


def test_static_hints(releases):
    old = cdc_chunks(releases.where("generation = 9"))
    new = releases.where("generation = 10")
    c = cut_lineage(static_leap_chunks(new, learnt(old, SMALL.min_size), accept="MT"))
    assert c.where("mode = 'leap'").count() > 0.3 * c.count()
    assert cuts(static_leap_chunks(new, learnt(old, SMALL.min_size), accept="FPT")) == cuts(cdc_chunks(new))


def test_sampling_keeps_copies_together(releases):
    c = cut_lineage(cdc_chunks(releases))
    whole = M.dedup_ratio(c).first()
    parts = [planner.sampled_ratio(c, p).first() for p in "0123456789abcdef"]
    assert sum(p.input_bytes for p in parts if p) == whole.input_bytes and sum(p.stored_bytes for p in parts if p) == whole.stored_bytes
    assert O.approx_ratio(c).first().approx_ratio == pytest.approx(c.count() / c.select("fp").distinct().count(), rel=0.1)


def test_planner_leaves_files_without_duplicates_alone(spark, sf):
    files = T.event_files(spark, sf)
    assert [r.choice for r in planner.plan_lineages(files).collect()] == ["regular"]
    assert cuts(planner.planned_chunks(files)) == cuts(cdc_chunks(files))


def test_likeness_of_equal_chunkings(releases):
    c = cut_lineage(cdc_chunks(releases))
    assert K.boundary_likeness(c, c).first().jaccard == 1 and K.resync_distance(c, c).first().off == 0
    assert K.chunk_set_likeness(c, c).first().ratio_kept == 1


# -- the behaviour that is reported ------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def edits(spark, sf):
    rows = X.fig_edits(spark, "/root/testdata/sf0.001").collect()
    return {(r.dataset, r.method): r for r in rows}


def test_ratio_falls_with_edits(edits):
    for kind in ("id", "overwrite"):
        r = [edits[(f"{kind}-{s * 100:g}-1", "regular")].ratio for s in workload.SHARES]
        assert r == sorted(r, reverse=True) and r[0] > 6 and r[-1] < 2.5


def test_rolled_bytes_follow_the_ratio(edits):
    for (d, m), r in edits.items():
        if m == "FF":
            assert r.rolled_ratio == pytest.approx(r.ratio, rel=0.25)
            assert r.rolled_ratio >= edits[(d, "FPT")].rolled_ratio
        if m in ("RWT", "MT"):
            # a hint that the last byte or the window lets pass may end where regular chunking would not, and cost a miss after it
            assert r.rolled_ratio >= 0.95 * edits[(d, "FPT")].rolled_ratio


def test_ratios_are_kept(edits):
    for (d, m), r in edits.items():
        if m == "FPT":
            assert r.ratio_kept == pytest.approx(1)
        elif m in ("RWT", "MT"):
            assert r.ratio_kept > 0.95
        elif m == "FF" and d.startswith("overwrite"):
            assert r.ratio_kept > 0.99
        elif m == "FF":
            assert 0.7 < r.ratio_kept < 1


def test_region_and_worst_case(spark):
    d = "/root/testdata/sf0.001"
    region = {(r.dataset, r.method): r.rolled_ratio for r in X.fig_region(spark, d).collect()}
    for m in ACCEPT:
        v = [x for (_, k), x in region.items() if k == m]
        assert max(v) < 1.2 * min(v)
    for r in X.fig_worst_case(spark, d).collect():
        assert r.hits == 0 and r.ratio_kept == pytest.approx(1) and r.rolled_ratio == pytest.approx(1)
        if r.method == "MT":
            assert r.speedup > 0.9


def test_edits_at_the_published_sizes(spark):
    d = "/root/testdata/sf0.01"
    rows = {r.method: r for r in X.fig_edits_standard(spark, d, kinds=("id",), shares=(0.016,)).collect()}
    assert rows["FPT"].ratio_kept == pytest.approx(1) and all(rows[m].ratio_kept > (0.7 if m == "FF" else 0.9) for m in ACCEPT)
    assert all(rows[m].speedup > 1.5 and rows[m].rolled_ratio > 3 for m in ACCEPT) and rows["regular"].speedup == 1


def test_blocks_of_a_base_hold_all_of_it(spark, sf):
    text = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").toPandas().text
    blocks = workload.base_blocks(spark, sf, 20_000).orderBy("block").collect()
    assert len(blocks) > 5 and "\n".join(bytes(b.content).decode() for b in blocks) == "\n".join(x or "" for x in text)
    chains = spark.createDataFrame([("a", "id", 0.1, 1.0, 3, 16), ("b", "overwrite", 0.1, 0.5, 2, 16)], workload.CHAIN_SCHEMA)
    files = workload.version_chain(workload.base_blocks(spark, sf, 20_000), chains)
    assert {(r.dataset, r.generation): r["count"] for r in files.groupBy("dataset", "generation").count().collect()} == {(c, g): len(blocks) for c, n in (("a", 3), ("b", 2)) for g in range(n)}


def test_running_sums_in_two_levels(spark):
    rows = [("d", f"l{k % 3}", k // 40, k * 7 % 120, k) for k in range(120)]
    d = spark.createDataFrame(rows, "dataset string, lineage string, generation int, file_id bigint, n bigint")
    got = {(r.lineage, r.generation, r.file_id): r.s for r in L.running_sums(d, {"n": "s"}).collect()}
    for lineage in ("l0", "l1", "l2"):
        total = 0
        for r in sorted(r[2:] for r in rows if r[1] == lineage):
            total += r[2]
            assert got[(lineage, r[0], r[1])] == total


def test_collections(spark):
    d = "/root/testdata/sf0.01"
    rows = {(r.dataset, r.method): r for r in X.fig_real(spark, d).collect()}
    ratios = [rows[(f"R{k}", "regular")].ratio for k in (1, 2, 4, 5, 6, 7, 8)]
    assert ratios == sorted(ratios)
    assert rows[("R8", "FF")].rolled_ratio > 30 and rows[("R1n", "FF")].rolled_ratio == 1
    for (n, m), r in rows.items():
        assert m != "FPT" or r.ratio_kept == pytest.approx(1), n
    slots = {(r.dataset, r.slot): r for r in X.fig_slots(spark, d).collect()}
    for n in ("R4", "R5", "R6", "R7", "R8"):
        assert slots[(n, 0)].of_lookups > 0.9
    cpu = {(r.dataset, r.method): r.cpu_speedup for r in X.fig_cpu(spark, d).collect()}
    assert 1.3 < cpu[("R8", "FF")] < 3 and cpu[("R1n", "FF")] == pytest.approx(1)
    thr = {(r.dataset, r.device, r.method): r for r in X.fig_throughput(spark, d).collect()}
    for n in ("R5", "R8"):
        assert thr[(n, "nvme", "regular")].mb_s < thr[(n, "nvme", "FF")].mb_s <= 1.01 * thr[(n, "nvme", "ideal")].mb_s
        assert thr[(n, "hdd", "fixed")].ratio < thr[(n, "hdd", "regular")].ratio


def plain_pool(chunks, k, least):
    """Hints of all chunks by fingerprint, newest first, from the rows in order."""
    lists, before = {}, None
    for r in sorted(chunks, key=lambda r: (r.generation, r.file_id, r.seq)):
        if r.seq and r.length >= least:
            lists[before].touch(r.length, r.last_byte, k)
        lists.setdefault(bytes.fromhex(r.fp), SizeList())
        before = bytes.fromhex(r.fp)
    return lists


@pytest.mark.parametrize("broadcast", [1 << 30, 2000])
@pytest.mark.parametrize("accept", ["MT", "RWT", "FPT"])
def test_rounds_share_one_index(spark, sf, accept, broadcast):
    """All files of a round against the hints of every round before, whatever lineage they came from."""
    files = cut_lineage(T.transcript_files(spark, sf).withColumn("lineage", F.lit("all")))
    rows = chunk_rounds(files, SMALL, accept=accept, most_rounds=3, broadcast_bytes=broadcast).collect()
    got = {}
    for r in rows:
        got.setdefault(r.file_id, []).append((r.seq, r.offset, r.length, r.fp))
    if accept == "FPT":
        want = {}
        for r in cdc_chunks(files).collect():
            want.setdefault(r.file_id, []).append((r.seq, r.offset, r.length, r.fp))
        assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}
    content = {r.file_id: (r.generation, bytes(r.content)) for r in files.collect()}
    bounds = round_bounds(files, 3)
    assert len(bounds) == 3
    for fid, parts in got.items():
        assert sum(x[2] for x in parts) == len(content[fid][1])
    if broadcast > 1 << 20:
        before = []
        for at, last in enumerate(bounds):
            first = bounds[at - 1] if at else -1
            pool = plain_pool(before, 2, SMALL.min_size)
            for fid, (g, c) in content.items():
                if first < g <= last and c:
                    own = leap_file(c, Overlay(pool), SMALL, accept=accept)
                    assert [(x[0], x[1], x[2], x[3]) for x in own] == sorted(got[fid])
            before += [r for r in rows if first < r.generation <= last]


def test_a_round_is_narrow_and_one_lineage_spreads(spark, sf, monkeypatch):
    plans = []
    given = leap.cut_lineage
    monkeypatch.setattr(leap, "cut_lineage", lambda df, by=None: plans.append(df._jdf.queryExecution().executedPlan().toString()) or given(df, by))
    files = cut_lineage(T.documents_files(spark, sf).repartition(8))
    out = chunk_rounds(files, SMALL, accept="FPT", most_rounds=2)
    assert cuts(out) == cuts(cdc_chunks(files))
    rounds = [p for p in plans if "MapInArrow" in p]
    assert len(rounds) == 2 and not any("Exchange" in p for p in rounds)


def test_long_lineages_run_in_parts(spark, sf):
    files = cut_lineage(T.documents_files(spark, sf))
    runs = leap.with_runs(files, 20_000).groupBy("_run", "_part").agg(F.sum("n_bytes").alias("b")).collect()
    assert len(runs) > 5
    out = leap._by_lineage(files, SMALL, HintParams(), "MT", run_chunks=100)
    assert {r.file_id: r.n for r in out.groupBy("file_id").agg(F.sum("length").alias("n")).collect()} == {r.file_id: r.n_bytes for r in files.collect() if r.n_bytes}
    whole = leap_chunks(T.release_files(spark, sf))
    assert cuts(whole) == cuts(leap._by_lineage(T.release_files(spark, sf), SMALL, HintParams(), "MT", run_chunks=1 << 30))


def test_chains_and_releases_are_made_where_they_are_chunked(spark, sf):
    """Feeds give the files of the relations, every method's costs and chunks those of the operators, and nothing but what files are made of is moved."""
    from leapchunk.operators import summary

    kw = {"kinds": ("id", "overwrite"), "shares": (0.08,), "versions": 4}
    for feed, files in ((workload.edit_feed(spark, sf, **kw), workload.edit_chains(spark, sf, **kw)), (workload.release_feed(spark, sf), T.release_files(spark, sf))):
        got = {(dataset, bytes(f)) for b in [list(feed.rows.toArrow().to_batches())] for dataset, made in feed.runs(iter(b), 1 << 30) for f in made()}
        assert got == {(r.dataset, bytes(r.content)) for r in files.collect()}
        # at most what the base takes, not what its versions take
        assert feed.rows.agg(F.sum(F.octet_length("content"))).first()[0] < 0.5 * files.agg(F.sum("n_bytes")).first()[0]
        costs, stored = summary.summarise(feed, ("regular", "MT"), SMALL, HintParams())
        have = {(r.dataset, r.method): (r.n, r.rolled, r.jumps) for r in costs.groupBy("dataset", "method").agg(F.sum("chunks").alias("n"), F.sum("bytes_rolled").alias("rolled"), F.sum("jumps").alias("jumps")).collect()}
        kept = {(r.dataset, r.method): (r.stored_bytes, r.unique_chunks) for r in stored.collect()}
        for m in ("regular", "MT"):
            chunks = X.chunk_by(files, m, SMALL)
            for r in M.total_costs(M.to_costs(chunks)).join(M.dedup_ratio(chunks).select("dataset", "stored_bytes", "unique_chunks"), "dataset").collect():
                assert have[r.dataset, m] == (r.chunks, r.bytes_rolled, r.jumps)
                assert kept[r.dataset, m] == (r.stored_bytes, r.unique_chunks)


def test_chunks_of_chains_of_one_base_are_moved_once(spark, sf):
    """Texts go through one exchange, and a chunk through one more, once for all chains and methods; nothing but sums is written."""
    from leapchunk.operators import summary

    feed = workload.edit_feed(spark, sf, kinds=("id",), shares=(0.016,), regions=(0.1, 0.25, 0.5, 1.0), versions=3)
    assert feed.rows._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning(block") == 1
    assert feed.names == tuple(f"id-1.6-{r:g}" for r in (0.1, 0.25, 0.5, 1.0))
    sent = []
    plain, summary.cut_lineage = summary.cut_lineage, lambda d: sent.append(d) or plain(d)
    try:
        _, stored = summary.summarise(feed, ("regular", "MT"), SMALL, HintParams())
    finally:
        summary.cut_lineage = plain
    assert len(sent) == 1 and "fp" not in sent[0].columns
    assert {(r.dataset, r.method) for r in stored.collect()} == {(n, m) for n in feed.names for m in ("regular", "MT")}
    # far fewer chunks are told of than chains have in all
    told = sent[0].where("method IS NULL").agg(F.sum("unique_chunks")).first()[0]
    assert told < stored.where("method = 'regular'").agg(F.sum("unique_chunks")).first()[0]


def test_hints_come_to_the_driver_packed(spark, sf):
    """Rounds send the driver a row for each batch and scope, not one for each hint, and the pools hold the same."""
    chunks = cdc_chunks(T.transcript_files(spark, sf))
    for scope in (("dataset",), ("dataset", "lineage")):
        table = cut_lineage(leap.hint_table(chunks, SMALL, 2, scope).coalesce(1))
        rows = leap.packed_hints(table, scope, 2).toArrow()
        packed, plain = leap.unpacked(rows, scope, 2), leap.split_pools(table.toArrow(), scope, 2)
        assert packed.keys() == plain.keys() == {tuple(r) for r in table.select(*scope).distinct().collect()}
        for key, pool in plain.items():
            assert all((getattr(pool, c) == getattr(packed[key], c)).all() for c in ("hi", "lo", "sizes", "lasts"))
        if scope == ("dataset",):
            assert rows.num_rows < table.count()


def test_order_digests_hold_no_snapshot(spark, sf):
    """Digests in one pass equal those of the snapshots, and each line is moved once."""
    want = {(r.generation, r.n_bytes, r.m) for r in T.order_snapshots(spark, sf).select("generation", "n_bytes", F.md5("content").alias("m")).collect()}
    assert {tuple(r) for r in T.order_digests(spark, sf).collect()} == want and len(want) > 5
    lines, _ = T.order_lines(spark, sf)
    assert lines.count() <= T.table(spark, sf, "orders").count()


def test_planned_ratios_of_a_feed(spark, sf):
    """The ratios of planned chunks, without the files or their chunks; a source without a name keeps its row."""
    want = M.dedup_ratio(planner.planned_chunks(T.release_files(spark, sf)), ("lineage",))
    got = planner.planned_ratios(workload.release_feed(spark, sf, dataset=F.col("source")))
    assert sorted(map(tuple, got.select(*want.columns).collect())) == sorted(map(tuple, want.collect()))
    feed = workload.release_feed(spark, sf, dataset=F.when(F.col("source") != F.col("source"), "x"))
    assert [r.lineage for r in planner.planned_ratios(feed).collect()] == [None]


def test_collections_are_made_where_they_are_chunked(spark, sf, monkeypatch):
    """Feeds of the collections give every file of them, in runs cut alike; no row that is moved holds a snapshot, and no snapshot comes in one piece."""
    from leapchunk.operators import summary

    monkeypatch.setattr(workload, "LINE_BLOCK", 4000)
    want = {(r.dataset, r.lineage, r.generation, r.file_id): bytes(r.content) for r in workload.real_files(spark, sf).collect()}
    got, pieces = {}, 0
    for feed in workload.real_feeds(spark, sf, SMALL):
        for dataset, files in feed.runs(iter(feed.rows.toArrow().to_batches()), 1 << 30):
            for key, f in zip(files.keys, files(), strict=True):
                if dataset in ("R3", "R4"):
                    held = list(f)
                    pieces, f = max(pieces, len(held)), b"".join(held)
                at = (dataset, files.lineage, *key)
                assert at not in got
                got[at] = bytes(f)
        if "generations" in feed.rows.columns:
            assert feed.rows.agg(F.max(F.octet_length("content"))).first()[0] <= 30_000 < max(len(c) for (n, *_), c in want.items() if n == "R3")
    assert got == want and pieces > 5
    # a file larger than a run stands alone
    assert summary.cut_runs([10, 60, 30, 5, 200, 5], 100) == [[0, 1, 2], [3], [4], [5]]


def test_collections_are_never_whole_rows(spark, sf, monkeypatch):
    """Run lengths and slots come from feeds, and the chunks of a feed are those of its files."""
    from leapchunk.operators import summary

    cols = ("dataset", "lineage", "generation", "file_id", "seq", F.lower(F.hex("fp")).alias("fp"), "length")
    feeds = [workload.order_feed(spark, sf, "R3", 12, False, SMALL), workload.release_feed(spark, sf, dataset="R2")]
    files = T.order_snapshots(spark, sf, 12, by_date=False).withColumn("dataset", F.lit("R3")).unionByName(T.release_files(spark, sf).withColumn("dataset", F.lit("R2")))
    assert sorted(map(tuple, summary.regular_chunks(feeds, SMALL).select(*cols).collect())) == sorted(map(tuple, cdc_chunks(files).select(*cols[:5], "fp", "length").collect()))

    def whole(*_):
        raise AssertionError("whole files")

    monkeypatch.setattr(workload, "real_files", whole)
    assert X.fig_lq_cdf(spark, sf).select("dataset").distinct().count() == 10  # nothing repeats in R1n


def test_list_lengths_in_one_pass(spark, sf):
    """A method may name its length of lists, so that all lengths share one pass and one regular chunking."""
    feed = workload.release_feed(spark, sf)
    both = {r.method: r for r in X.compare(feed, ("regular", "RWT/1", "RWT/4")).drop("dataset").collect()}
    for k in (1, 4):
        want = next(r for r in X.compare(feed, ("regular", "RWT"), hints=HintParams(k=k)).drop("dataset").collect() if r.method == "RWT")
        assert both[f"RWT/{k}"][1:] == want[1:]


def test_large_lineages_that_grow_are_chunked_once(spark, sf, monkeypatch):
    """First files of all runs of a lineage are one pass of a method; sums and chunks are those of each run by itself."""
    from leapchunk.operators import summary

    feed = workload.release_feed(spark, sf)
    methods = ("regular", "fixed", *ACCEPT, "RWT/1")
    out = []
    for runs in (1 << 20, 60):
        monkeypatch.setattr(summary, "RUN_CHUNKS", runs)
        for together in (1 << 30, 0):
            monkeypatch.setattr(summary, "TOGETHER", together)
            costs, stored = summary.summarise(feed, methods, SMALL, HintParams())
            key = ("dataset", "method")
            out.append((sorted(map(tuple, stored.select(*key, "stored_bytes", "unique_chunks").collect())), sorted(map(tuple, costs.drop("seconds").select(*key, *M.SUMMED, "hits", "tries").collect()))))
    assert out[0] == out[1] and out[2] == out[3] and out[0] != out[2]
    # every run knows the others of its lineage
    runs = list(summary.growing_runs("d", memoryview(bytes(range(256)) * 400), [20_000, 40_000, 60_000, 80_000, 102_400], 10_000))
    assert [f.grown[1:] for _, f in runs] == [([[20_000], [40_000], [60_000], [80_000], [102_400]], k) for k in range(5)]


def test_least_sizes_in_one_pass(spark, sf):
    """A method may name its least chunk size: texts and edits are made once for all, and the rows are those of each size by itself."""
    feed = workload.edit_feed(spark, sf, kinds=("id",), shares=(0.016,), versions=3)
    got = X.compare(feed, params=SMALL_WIDE, least=(64, 256))
    for n in (64, 256):
        want = X.compare(feed, params=replace(SMALL_WIDE, min_size=n))
        assert sorted(map(tuple, got.where(f"min_size = {n}").drop("min_size").collect())) == sorted(map(tuple, want.collect()))
    assert got.columns == [*want.columns, "min_size"]


def test_chunks_go_packed(spark, sf):
    """What is shuffled of a distinct chunk is its digest and a few bytes."""
    from leapchunk.operators import summary

    feed = workload.release_feed(spark, sf)
    _, stored = summary.summarise(feed, ("regular", "FPT"), SMALL, HintParams())
    n = stored.where("method = 'regular'").first().unique_chunks
    held = summary.Distinct()
    for dataset, files in feed.runs(iter(feed.rows.toArrow().to_batches()), 1 << 30):
        for f in files():
            rows = list(summary.cdc_rows(f, SMALL, show=bytes))
            held.add([r[3] for r in rows], [r[2] for r in rows], 3)
    data = list(held.packed(4))
    assert sum(c for _, d in data for *_, c in summary.totals([d])) == n
    assert sum(len(d) for _, d in data) < 24 * n


@pytest.fixture(scope="module")
def tiny_runs():
    """Runs of a million expected chunks would be runs of 1 MB: only regular chunking of fixed size knows the expected size otherwise."""
    return replace(SMALL, avg_size=1)


def test_large_collections_keep_their_hints(spark, tiny_runs):
    """Costs, ratios and hits of every test are those of whole lineages, whatever their size."""
    d = "/root/testdata/sf0.01"
    feeds = lambda p: [workload.order_feed(spark, d, "R4", 6, True, p), workload.line_feed(T.event_lines(spark, d), ["event_id"], p)]
    for feed in feeds(tiny_runs):
        made = [files for b in [feed.rows.toArrow().to_batches()] for _, files in feed.runs(iter(b), None)]
        assert len(made) == 1
    key = lambda r: (r.dataset, r.method)
    assert sorted(X.fig_real(spark, d, tiny_runs).collect(), key=key) == sorted(X.fig_real(spark, d).collect(), key=key)


def test_slots_of_large_collections(spark, tiny_runs):
    """Accepted hints stand where they stand in whole lineages, whatever their size."""
    d = "/root/testdata/sf0.01"
    key = lambda r: (r.dataset, r.slot)
    assert sorted(X.fig_slots(spark, d, tiny_runs).collect(), key=key) == sorted(X.fig_slots(spark, d).collect(), key=key)


def test_a_lineage_of_any_size_has_one_pool(spark, sf, tiny_runs):
    files = cut_lineage(T.release_files(spark, "/root/testdata/sf0.01").withColumn("lineage", F.lit("all")))
    assert files.agg(F.sum("n_bytes")).first()[0] > 4 << 20
    for accept in ("FF", "MT"):
        assert cuts(leap_chunks(files, tiny_runs, accept=accept)) == cuts(leap_chunks(files, accept=accept))
    # hints beyond those that are kept in memory are not lost either
    assert cuts(leap_chunks(files, hints=HintParams(max_entries=100))) == cuts(leap_chunks(files))


ROUNDS = [("FF", "shared"), ("MT", "shared"), ("MT", "snapshot"), ("RWT", "shared")]


@pytest.fixture(scope="module")
def many_generations(spark, sf):
    """Files of three lineages and 20 generations, some of which hold several files, and one file without a generation."""
    d = T.transcript_files(spark, sf).where("file_id < 3000")
    d = d.withColumn("lineage", (F.col("file_id") % 3).cast("string")).withColumn("generation", F.when(F.col("file_id") > 0, ((F.floor(F.col("file_id") / 100) + F.col("file_id") % 100) % 20).cast("int")))
    return cut_lineage(d)


@pytest.mark.parametrize("accept,exec", ROUNDS)
def test_every_generation_is_a_round(many_generations, accept, exec):
    """However many there are, a file reads the hints of all generations before its own and of no other."""
    got = {}
    rows = leap_chunks(many_generations, accept=accept, exec=exec).collect()
    for r in rows:
        got.setdefault((r.lineage, r.generation, r.file_id), []).append((r.seq, r.offset, r.length, r.fp, r.slot))
    files = sorted([(-1 if r.generation is None else r.generation, r.file_id, r.lineage, bytes(r.content)) for r in many_generations.collect() if r.content], key=lambda f: f[:2])
    assert len({g for g, *_ in files}) > 16
    for lineage in {f[2] for f in files} if exec == "snapshot" else [...]:
        pool, now, before = {}, None, []
        for g, fid, own, content in files:
            if lineage not in (..., own):
                continue
            if max(g, 0) != now:
                now = max(g, 0)
                pool = plain_pool([r for r in before], 2, SMALL.min_size)
            want = leap_file(content, Overlay(pool), SMALL, accept=accept)
            key = (own, None if g < 0 else g, fid)
            assert [(x[0], x[1], x[2], x[3], x[7]) for x in want] == sorted(got[key])
            before += [r.__class__(**{**r.asDict(), "generation": -1 if r.generation is None else r.generation}) for r in rows if (r.lineage, r.generation, r.file_id) == key]


@pytest.mark.parametrize("accept,exec", ROUNDS)
def test_hints_that_are_not_broadcast_are_the_same(many_generations, monkeypatch, accept, exec):
    """Rows do not depend on whether tasks get the hints by a broadcast or from the shared folder."""
    monkeypatch.setattr(leap, "FILE_BYTES", 300, raising=False)
    scope = ("dataset", "lineage") if exec == "snapshot" else ("dataset",)
    some = many_generations.where("generation IS NULL OR generation < 7")
    out = [sorted(map(str, chunk_rounds(some, SMALL, accept=accept, scope=scope, broadcast_bytes=n).collect())) for n in (1 << 30, 20_000, 0)]
    assert out[0] == out[1] == out[2] and any("'leap'" in r for r in out[0])
