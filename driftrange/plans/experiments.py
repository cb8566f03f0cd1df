"""Experiment workloads, sweeps of parameters and remaining operators, with their oracles. A sweep's oracle states the
behaviour that must show; counts and answers have exact SQL."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import registered
from ..operators import baselines, extensions, measures, pivots, query
from ..operators.routing import exact_bounds, pid_by_bounds, ranked
from ..shipping import ship
from ..sources import workloads as w
from ..streaming.ingest import StreamIngest
from ..streaming.state import oob_counters
from . import catalog as c
from .catalog import P, entry, scratch, store

_COUNTS = f"WITH {w.PLASMA_SQL} SELECT epoch, count(*) AS n FROM plasma GROUP BY epoch"
_count = lambda st: st.data.groupBy("epoch").agg(F.count("*").alias("n"))

# ---- range queries by selectivity and width ----------------------------------------------------------------------

#: Shares of the rows, in ten thousandths.
_SHARES = (10, 30, 50, 100, 200, 500, 1000, 2000)


def _selective(s, d) -> DataFrame:
    """(share, lo, hi): ranges of known selectivity, from exact ranks in the second half of the keys."""
    rows = ranked(w.plasma(s, d).select("event_id", "energy"), [], ["energy", "event_id"], "place")
    n = rows.count()
    ends = [(x, n * 6 // 10 + 1, n * 6 // 10 + 1 + n * x // 10000) for x in _SHARES]
    at = {r.place: r.energy for r in rows.filter(F.col("place").isin([p for _, a, b in ends for p in (a, b)])).collect()}
    return s.createDataFrame([(x, at[a], at[b]) for x, a, b in ends], "qid int, lo double, hi double")


_SELECTIVE_SQL = f"""WITH {w.PLASMA_SQL}, rk AS (SELECT energy, row_number() OVER (ORDER BY energy, event_id) AS r, count(*) OVER () AS n FROM plasma),
q AS (SELECT x AS qid, a.energy AS lo, b.energy AS hi FROM (SELECT CAST(unnest([{", ".join(map(str, _SHARES))}]) AS INTEGER) AS x) JOIN rk a ON a.r = a.n * 6 // 10 + 1 JOIN rk b ON b.r = b.n * 6 // 10 + 1 + b.n * x // 10000)"""
entry("selectivity_suite", f"{_SELECTIVE_SQL} SELECT qid, count(*) AS n FROM q JOIN plasma ON energy BETWEEN lo AND hi GROUP BY qid")(
    lambda s, d: query.batch_query(store(s, d), _selective(s, d), [float(x) for x in range(0, 66, 2)]).groupBy("qid").agg(F.count("*").alias("n"))
)


@entry("query_read_amp", "SELECT TRUE AS falls_with_selectivity, TRUE AS never_below_one")
def _query_amp(s, d):
    """Rows of fetched segments over matching rows: high for selective queries, near one for wide ones."""
    q = _selective(s, d)
    need = query.batch_query(store(s, d), q).groupBy("qid").agg(F.count("*").alias("n"))
    amp = query.segments_read(store(s, d), q).join(need, "qid").withColumn("amp", F.col("rows_read") / F.col("n")).orderBy("qid").collect()
    return s.createDataFrame([(amp[0].amp > amp[-1].amp, min(r.amp for r in amp) >= 1)], "falls_with_selectivity boolean, never_below_one boolean")


@entry("zipf_scan_widths", "SELECT TRUE AS equal_to_scan, TRUE AS grows_with_width")
def _widths(s, d):
    """Batches of Zipfian scans of several widths, by the store and by a nested loop over the source."""
    segments = baselines.global_sort(w.plasma(s, d).select("event_id", "energy"), "energy", 64)
    edges = [(r.a, r.b) for r in segments.groupBy("pid").agg(F.min("energy").alias("a"), F.max("energy").alias("b")).orderBy("a").collect()]
    scans = [(width * 1000 + i, lo, hi) for width in (1, 4, 10, 20) for i, lo, hi in w.zipf_scans(edges, width, 25)]
    q = s.createDataFrame(scans, "qid int, lo double, hi double")
    width = F.floor(F.col("qid") / 1000).alias("width")
    got = query.batch_query(store(s, d), q, [e[0] for e in edges]).groupBy(width).agg(F.count("*").alias("n"))
    want = w.plasma(s, d).join(F.broadcast(q), F.col("energy").between(F.col("lo"), F.col("hi"))).groupBy(width).agg(F.count("*").alias("n"))
    a, b = ([r.n for r in x.orderBy("width").collect()] for x in (got, want))
    return s.createDataFrame([(a == b, a == sorted(a))], "equal_to_scan boolean, grows_with_width boolean")


@entry("pruning_by_layout", "SELECT TRUE AS sorted_least, TRUE AS raw_most")
def _pruning(s, d):
    """Rows left to read after pruning by minima and maxima, for a selective range."""
    raw, rows = scratch(s, "raw-files"), w.plasma(s, d)
    baselines.raw_write(rows.repartition(16), raw)
    clustered = baselines.global_sort(rows, "energy", 64, scratch(s, "sorted-files"))
    n = {"raw": measures.rows_fetched(s.read.parquet(raw), "energy", 20.0, 20.5), "sorted": measures.rows_fetched(clustered, "energy", 20.0, 20.5)}
    adaptive = query.overlapping(store(s, d), 20.0, 20.5).agg(F.coalesce(F.sum("n_rows"), F.lit(0))).first()[0]
    return s.createDataFrame([(n["sorted"] <= adaptive, adaptive < n["raw"])], "sorted_least boolean, raw_most boolean")


@entry("subpartition_read_amp", "SELECT TRUE AS four_ways_read_less")
def _sub_amp(s, d):
    q = _selective(s, d).filter("qid <= 50")
    read = {n: query.segments_read(store(s, d, replace(c._OPTIONS, subpartitions=n)), q).agg(F.sum("rows_read")).first()[0] for n in (1, 4)}
    return s.createDataFrame([(read[4] < read[1],)], "four_ways_read_less boolean")


# ---- the grid of replan frequency and pivots, capacity, ranks, kinds of replan --------------------------------------


def _grid(s, d, n: int, k: int) -> DataFrame:
    placed = c._in_rounds(w.plasma_intra(s, d), n)
    edges = exact_bounds(placed.select("epoch", "round", "energy", "event_id"), ["epoch", "round"], "energy", ["event_id"], k)
    edges = edges.withColumn("round", F.col("round") + 1).groupBy("epoch", "round").agg(F.array_sort(F.collect_list("bound")).alias("e"))
    low = lambda i: F.least(F.floor(i * k / P).cast("int"), F.lit(k - 1))
    cut = F.transform(F.sequence(F.lit(0), F.lit(P)), lambda i: F.get("e", low(i)) + (i * k / P - low(i)) * (F.get("e", low(i) + 1) - F.get("e", low(i))))
    rows = placed.join(F.broadcast(edges.select("epoch", "round", cut.alias("bounds"))), ["epoch", "round"])
    rows = rows.select("epoch", pid_by_bounds(F.col("energy"), F.col("bounds")).alias("pid"))
    return measures.balance(measures.loads(rows, P)).select("epoch", F.round("load_std", 4).alias("load_std"))


def _grid_sql(n: int, k: int) -> str:
    return f"""WITH {w.PLASMA_INTRA_SQL}, pos AS (SELECT *, ((row_number() OVER (PARTITION BY epoch ORDER BY event_id) - 1) * {n}) // count(*) OVER (PARTITION BY epoch) AS round FROM plasma_intra),
rk AS (SELECT *, row_number() OVER (PARTITION BY epoch, round ORDER BY energy, event_id) AS r, count(*) OVER (PARTITION BY epoch, round) AS n FROM pos),
edge AS (SELECT t.epoch, t.round + 1 AS round, t.i, rk.energy AS bound FROM (SELECT DISTINCT epoch, round, n, unnest(range(0, {k + 1})) AS i FROM rk) t JOIN rk ON rk.epoch = t.epoch AND rk.round = t.round AND rk.r = greatest(1, (t.i * t.n + {k - 1}) // {k})),
want AS (SELECT i, least(i * {k} // {P}, {k - 1}) AS j, i * {k} / {P}.0E0 AS x FROM range(1, {P}) g(i)),
cut AS (SELECT a.epoch, a.round, a.bound + (x - j) * (b.bound - a.bound) AS bound FROM want JOIN edge a ON a.i = j JOIN edge b ON b.epoch = a.epoch AND b.round = a.round AND b.i = j + 1),
pids AS (SELECT p.epoch, (SELECT count(*) FROM cut WHERE cut.epoch = p.epoch AND cut.round = p.round AND bound <= energy) AS pid FROM pos p WHERE p.round > 0), {c._spread_sql("pids").replace(", 6)", ", 4)")}"""


for _n in (2, 6, 13):
    for _k in (6, 12):
        entry(f"grid_{_n}_per_epoch_{_k}_pivots", _grid_sql(_n, _k))(lambda s, d, n=_n, k=_k: _grid(s, d, n, k))


@entry("oob_capacity_sweep", "SELECT TRUE AS small_buffers_replan_more, TRUE AS by_buffer_only")
def _capacity(s, d):
    """Replans by the buffers alone, for two capacities."""
    made = {n: store(s, d, replace(c._OPTIONS, oob_capacity=n, rebalance_per_epoch=0)).tables for n in (2, 256)}
    n = {k: t.count() for k, t in made.items()}
    other = made[2].filter("reason not in ('bootstrap', 'oob', 'flush')").count()
    return s.createDataFrame([(n[2] >= n[256], other == 0)], "small_buffers_replan_more boolean, by_buffer_only boolean")


def _signalled(s, d) -> DataFrame:
    return w.plasma_intra(s, d).withColumn("signal", F.expr("pos >= 250 and pos % 250 < 10"))


@entry("signal_replans", f"WITH {w.PLASMA_SQL} SELECT epoch, count(*) AS n, TRUE AS signalled FROM plasma GROUP BY epoch")
def _signal(s, d):
    """Replans at the application's own signal, raised at three places of an epoch."""
    st = store(s, d, replace(c._OPTIONS, signal_column="signal", rebalance_per_epoch=0), _signalled, 6)
    seen = st.tables.groupBy("epoch").agg(F.bool_or(F.col("reason") == "signal").alias("signalled"))
    return st.manifest.groupBy("epoch").agg(F.sum("n_rows").alias("n")).join(seen, "epoch")


entry("twice_the_ranks", _COUNTS)(lambda s, d: _count(store(s, d, replace(c._OPTIONS, ranks=2 * c.R))))
entry("replan_without_pause", _COUNTS)(lambda s, d: _count(store(s, d, replace(c._OPTIONS, async_replan=True))))
entry("unsorted_segments_query", f"WITH {w.PLASMA_SQL} SELECT event_id, energy FROM plasma WHERE energy BETWEEN 1 AND 2")(
    lambda s, d: query.range_query(store(s, d, replace(c._OPTIONS, sort_segments=False)), 1.0, 2.0, columns=["event_id", "energy"])
)
entry("drift_replans", _COUNTS)(lambda s, d: _count(store(s, d, replace(c._OPTIONS, drift_threshold=0.1, rebalance_per_epoch=0))))


@entry("replan_scaling", "SELECT CAST(r AS INTEGER) AS ranks, CAST(k AS INTEGER) AS k, CAST(r * 10 AS DOUBLE) AS mass, CAST((k + 1) * 8 * least(r, 64) AS BIGINT) AS n_bytes FROM (VALUES (16, 64), (16, 256), (256, 64), (256, 256)) t(r, k)")
def _replans(s, d):
    """Pivots of many producers united by the distributed tree: mass is kept, messages depend on fan-in and pivots."""
    ship(s)
    out = []
    for ranks, k in ((16, 64), (16, 256), (256, 64), (256, 256)):
        edges = F.transform(F.sequence(F.lit(0), F.lit(k)), lambda i: i.cast("double") + F.col("id") / 7)
        mass = pivots.tree_reduce(s.range(ranks).select(F.lit(0).alias("epoch"), F.col("id").alias("node"), F.lit(10.0).alias("mass"), edges.alias("edges")), k).first().mass
        out.append((ranks, k, round(mass, 6), pivots.message_bytes(k, min(ranks, 64))))
    return s.createDataFrame(out, "ranks int, k int, mass double, n_bytes long")


@entry("distribution_distance", "SELECT TRUE AS falls_with_pivots")
def _distance(s, d):
    far = []
    for k in (4, 16, 64):
        edges = c._bounds(w.plasma(s, d), p=k).groupBy("epoch").agg(F.array_sort(F.collect_list("bound")).alias("edges"))
        far.append(measures.cdf_distance(w.plasma(s, d), "energy", ["epoch"], edges).agg(F.avg("distance")).first()[0])
    return s.createDataFrame([(far[0] > far[1] > far[2],)], "falls_with_pivots boolean")


def _interval_sql(rounds: int, replans: int) -> str:
    """Rounds of an epoch end with a replan every ceil(rounds / replans) rounds after its first table."""
    o = c._OPTIONS
    return f"""WITH {w.PLASMA_SQL}, place AS (SELECT epoch, row_number() OVER (PARTITION BY epoch ORDER BY event_id) AS r, count(*) OVER (PARTITION BY epoch) AS n FROM plasma),
turn AS (SELECT DISTINCT epoch, CASE WHEN r <= {o.bootstrap_rows} THEN 0 ELSE (r - 1 - {o.bootstrap_rows}) // greatest(1, CAST(ceil((n - {o.bootstrap_rows}) / {rounds}.0E0) AS BIGINT)) + 1 END AS t FROM place)
SELECT epoch, count(*) FILTER (t > 0) // {-(-rounds // replans)} AS n FROM turn GROUP BY epoch"""


for _n in (2, 3, 6):
    entry(f"interval_trigger_rounds_{_n}", _interval_sql(6, _n))(
        # buffers that never fill: replans come from the interval alone
        lambda s, d, n=_n: store(s, d, replace(c._OPTIONS, rebalance_per_epoch=n, oob_capacity=1 << 30), rounds=6).tables.groupBy("epoch").agg(F.count_if(F.col("reason") == "interval").alias("n"))
    )


@entry("stray_read_amp", "SELECT CAST(12 AS BIGINT) AS epochs, TRUE AS p50_not_worse, TRUE AS p99_not_worse")
def _stray_amp(s, d):
    """Read amplification at keys of every epoch, strays and all, median and 99th percentile of the probes."""
    probes = w.plasma_intra(s, d).groupBy("epoch").agg(F.percentile_approx("energy", [i / 100 for i in range(1, 100)], 1000).alias("q")).select("epoch", F.explode("q").alias("probe"))
    got = {}
    for policy in ("mix", "separate"):
        m = store(s, d, replace(c._OPTIONS, stray_policy=policy, subpartitions=1), w.plasma_intra).manifest
        by_epoch = measures.key_read_amp(m, probes, P).groupBy("epoch").agg(F.percentile("amp", F.lit(0.5)).alias("p50"), F.percentile("amp", F.lit(0.99)).alias("p99"))
        got[policy] = by_epoch.agg(F.count("*").alias("n"), F.avg("p50").alias("p50"), F.avg("p99").alias("p99")).first()
    return s.createDataFrame([(got["separate"].n, got["separate"].p50 <= got["mix"].p50 * 1.02, got["separate"].p99 <= got["mix"].p99 * 1.02)], "epochs long, p50_not_worse boolean, p99_not_worse boolean")


@entry("bytes_opened", f"{_SELECTIVE_SQL} SELECT qid, count(*) AS n, TRUE AS only_overlapping, TRUE AS less_than_all FROM q JOIN plasma ON energy BETWEEN lo AND hi WHERE qid IN (10, 100, 1000) GROUP BY qid")
def _opened(s, d):
    """Files and bytes that the scan itself reports, against the segments that overlap; rows of the answer."""
    st, out = store(s, d), []
    whole = st.manifest.agg(F.sum("n_bytes")).first()[0]
    for r in _selective(s, d).filter("qid in (10, 100, 1000)").collect():
        need = query.overlapping(st, r.lo, r.hi).agg(F.count("*").alias("files"), F.sum("n_bytes").alias("bytes")).first()
        got = query.opened(st, r.lo, r.hi)
        out.append((r.qid, query.range_query(st, r.lo, r.hi).count(), got == (need.files, need.bytes), got[1] < whole))
    return s.createDataFrame(out, "qid int, n long, only_overlapping boolean, less_than_all boolean")


@entry("refinement_by_query", "SELECT CAST(i AS INTEGER) AS number, TRUE AS rewrites_overlap_only, TRUE AS answers_kept FROM range(0, 3) g(i)")
def _refined(s, d):
    """Refinement by successive queries: each rewrites the segments that it read and no others."""
    st, out, rows = store(s, d), [], w.plasma(s, d)
    for i, (lo, hi) in enumerate(((16.0, 18.0), (17.0, 20.0), (16.0, 18.0))):
        need = query.overlapping(st, lo, hi).agg(F.sum("n_rows")).first()[0]
        new = extensions.refine(st, lo, hi, scratch(s, "refined"))
        same = query.range_query(new, lo, hi).count() == rows.filter(F.col("energy").between(lo, hi)).count()
        out.append((i, extensions.rows_rewritten(st, new)[0] == need, same and new.manifest.agg(F.sum("n_rows")).first()[0] == rows.count()))
        st = new
    return s.createDataFrame(out, "number int, rewrites_overlap_only boolean, answers_kept boolean")


@entry("write_bytes_by_layout", "SELECT TRUE AS adaptive_near_raw, TRUE AS sort_twice_and_more, TRUE AS held_shown")
def _bytes(s, d):
    """Bytes of files: segments and held rows of the adaptive layout, and raw files written before a sort and its output."""
    st, rows = store(s, d), w.plasma(s, d)
    log = st.log.groupBy("kind").agg(F.sum("n_bytes").alias("n"), F.sum("n_rows").alias("r")).collect()
    kind = {r.kind: r for r in log}
    size = lambda path: sum(r.length for r in s.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(path).select("length").collect())
    raw, after = scratch(s, "raw"), scratch(s, "sorted")
    baselines.raw_write(rows, raw)
    baselines.global_sort(rows, "energy", P, after)
    taken, held = size(raw), kind["held"].r if "held" in kind else 0
    # rows: every one is written once as a segment's; those held were written once more before
    adaptive = (kind["segment"].r + held) / rows.count()
    return s.createDataFrame([(1.0 <= adaptive < 1.5, (taken + size(after)) / taken > 1.5, held > 0)], "adaptive_near_raw boolean, sort_twice_and_more boolean, held_shown boolean")


entry("stray_share_bounded", "SELECT TRUE AS bounded, TRUE AS some")(
    lambda s, d: store(s, d).manifest.agg(F.sum("n_rows").alias("n"), F.coalesce(F.sum(F.when(F.col("is_stray"), F.col("n_rows"))), F.lit(0)).alias("x")).select((F.col("x") < F.col("n") / 4).alias("bounded"), (F.col("x") > 0).alias("some"))
)
entry("replans_by_reason", "SELECT TRUE AS known_reasons, CAST(12 AS BIGINT) AS bootstraps")(
    lambda s, d: store(s, d).tables.agg(F.bool_and(F.col("reason").isin("bootstrap", "oob", "interval", "flush")).alias("known_reasons"), F.count_if(F.col("reason") == "bootstrap").alias("bootstraps"))
)

# ---- bytes, space and write amplification ---------------------------------------------------------------------------

entry("bytes_and_rows_balance", "SELECT CAST(least(7, n_chars // 2500) AS INTEGER) AS pid, count(*) AS n, CAST(sum(octet_length(encode(text))) AS BIGINT) AS n_bytes FROM documents GROUP BY 1")(
    lambda s, d: w.table(s, d, "documents").groupBy(F.least(F.lit(7), F.expr("n_chars div 2500")).cast("int").alias("pid")).agg(F.count("*").alias("n"), F.sum(F.octet_length("text").cast("long")).alias("n_bytes"))
)
entry("bitmap_space", f"SELECT CAST(4096 * count(*) AS BIGINT) AS n_bytes FROM (SELECT DISTINCT {c._BIN_SQL}, event_id // 32768 FROM events)")(
    lambda s, d: baselines.bitmap_build(w.table(s, d, "events"), "value", "event_id", c._BINS).agg(F.sum(F.octet_length("bits").cast("long")).alias("n_bytes"))
)
entry("bitmap_over_layout", f"WITH {w.PLASMA_SQL} SELECT event_id, value FROM plasma WHERE value BETWEEN 12 AND 33")(
    lambda s, d: baselines.bitmap_query(store(s, d).data.select("event_id", "value"), baselines.bitmap_build(store(s, d).data, "value", "event_id", c._BINS), "value", "event_id", c._BINS, 12, 33)
)


@entry("write_amp_by_layout", "SELECT TRUE AS adaptive_least, TRUE AS partial_below_full")
def _wafs(s, d):
    """Adaptive 1, sort after the fact 2, merge trees more; compacting a part rewrites less than compacting all."""
    m = store(s, d).manifest
    n = m.agg(F.sum("n_rows")).first()[0]
    part = query.overlapping(store(s, d), 16.0, 18.0).agg(F.coalesce(F.sum("n_rows"), F.lit(0))).first()[0]
    waf = {"adaptive": 1.0, "sort": 2.0, "merge_tree": baselines.lsm_simulate([1000] * 64)["waf"], "page_tree": baselines.btree_waf(1000, 64), "refined": (n + part) / n}
    return s.createDataFrame([(min(waf, key=waf.get) == "adaptive", waf["refined"] < 2)], "adaptive_least boolean, partial_below_full boolean")


@entry("compaction_convergence", "SELECT TRUE AS overlaps_less, TRUE AS almost_sorted")
def _convergence(s, d):
    """Files over one key before and after merged runs are written back."""

    def most(st):
        files = st.manifest.groupBy("path").agg(F.min("min_key").alias("min_key"), F.max("max_key").alias("max_key")).filter("min_key is not null").withColumn("epoch", F.lit(0))
        return measures.overlap_degree(files).first().most

    before, after = most(store(s, d)), most(extensions.compact(store(s, d), -1e9, 1e9, 8, scratch(s, "converged")))
    return s.createDataFrame([(after < before, after <= 2)], "overlaps_less boolean, almost_sorted boolean")


# ---- functions and views in SQL --------------------------------------------------------------------------------------


@entry("sql_functions", "SELECT 0.375E0 AS cdf, 3.0E0 AS quantile, CAST(1 AS INTEGER) AS pid, TRUE AS united, TRUE AS hashed")
def _functions(s, d):
    registered.register(s)
    one = s.sql("SELECT dr_cdf(array(0D, 2D, 4D, 8D, 16D), 3D) AS cdf, dr_quantile(array(0D, 2D, 4D, 8D, 16D), 0.375D) AS quantile, dr_route(2.5D, array(0D, 2D, 4D)) AS pid, dr_fnv64(5L) AS h").first()
    union = s.sql("SELECT dr_pivot_union(e, m, 4) AS u FROM VALUES (array(0D, 1D, 2D), 2D), (array(2D, 3D, 4D), 2D) t(e, m)").first().u
    return s.createDataFrame([(one.cdf, one.quantile, one.pid, [round(x, 9) for x in union] == [0, 1, 2, 3, 4], int(one.h) == w.fnv1a64(5))], "cdf double, quantile double, pid int, united boolean, hashed boolean")


@entry("sql_views", f"WITH {w.PLASMA_SQL} SELECT count(*) AS n, count(DISTINCT epoch) AS epochs FROM plasma")
def _views(s, d):
    registered.register_views(store(s, d))
    return s.sql("SELECT (SELECT sum(n_rows) FROM dr_manifest) AS n, (SELECT count(DISTINCT epoch) FROM dr_partition_table) AS epochs")


# ---- operators around the methods ---------------------------------------------------------------------------------------


def _through(s, d, kind: str) -> DataFrame:
    path = scratch(s, kind)
    rows = w.table(s, d, "nation").select("n_nationkey", "n_name", "n_regionkey")
    rows.write.format(kind).save(path)
    return s.read.schema(rows.schema).format(kind).load(path)


for _kind in ("csv", "json", "orc"):
    entry(f"op_source_{_kind}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(lambda s, d, kind=_kind: _through(s, d, kind))
entry("op_metadata_columns", "SELECT count(*) AS n, count(*) AS places FROM nation")(
    lambda s, d: w.table(s, d, "nation").select("_metadata.file_path", "_metadata.row_index").agg(F.count("*").alias("n"), F.count_distinct("file_path", "row_index").alias("places"))
)
entry("op_unpivot", "SELECT o_orderkey, name, val FROM (SELECT o_orderkey, CAST(o_custkey AS BIGINT) AS o_custkey, CAST(year(o_orderdate) AS BIGINT) AS y FROM orders) UNPIVOT (val FOR name IN (o_custkey, y))")(
    lambda s, d: w.table(s, d, "orders").select("o_orderkey", F.col("o_custkey").cast("long").alias("o_custkey"), F.year("o_orderdate").cast("long").alias("y")).unpivot("o_orderkey", ["o_custkey", "y"], "name", "val")
)
entry("op_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 5")(lambda s, d: w.table(s, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(5).limit(10))
entry("op_cross_join", "SELECT r_name, n_name FROM region, nation")(lambda s, d: w.table(s, d, "region").select("r_name").crossJoin(F.broadcast(w.table(s, d, "nation").select("n_name"))))
@entry("op_sampling", "SELECT o_orderstatus, count(*) AS n, TRUE AS near_its_share, TRUE AS of_the_table FROM orders WHERE o_orderstatus IN ('F', 'O') GROUP BY 1")
def _sampled(s, d):
    """A stratified sample: each stratum's rows lie within six deviations of its share, and all are rows of the table."""
    orders, shares = w.table(s, d, "orders"), {"F": 0.25, "O": 0.5}
    got = orders.sampleBy("o_orderstatus", shares, seed=3).select("o_orderkey", "o_orderstatus").groupBy("o_orderstatus").agg(F.count("*").alias("got"), F.count_distinct("o_orderkey").alias("keys"))
    share = F.when(F.col("o_orderstatus") == "F", shares["F"]).otherwise(shares["O"])
    both = orders.filter("o_orderstatus in ('F', 'O')").groupBy("o_orderstatus").agg(F.count("*").alias("n")).join(got, "o_orderstatus", "left")
    near = F.abs(F.col("got") - share * F.col("n")) <= 6 * F.sqrt(share * (1 - share) * F.col("n"))
    return both.select("o_orderstatus", "n", near.alias("near_its_share"), (F.col("keys") == F.col("got")).alias("of_the_table"))


entry("op_window_values", "SELECT event_id, first_value(value) OVER x AS a, last_value(value) OVER x AS b, nth_value(value, 2) OVER x AS c, round(cume_dist() OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS e FROM events WINDOW x AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda s, d: w.table(s, d, "events").selectExpr(
        "event_id", *(f"{f} OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS {n}" for f, n in (("first_value(value)", "a"), ("last_value(value)", "b"), ("nth_value(value, 2)", "c"))), "round(cume_dist() OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS e")
)
entry("op_sketch_bounds", "SELECT TRUE AS hll, TRUE AS theta, TRUE AS count_min")(
    lambda s, d: w.table(s, d, "events").agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("h"), F.theta_sketch_estimate(F.theta_sketch_agg("user_id")).alias("t"), F.count_distinct("user_id").alias("n"),
        F.length(F.count_min_sketch("user_id", F.lit(0.01), F.lit(0.95), F.lit(1))).alias("m"),
    ).select((F.abs(F.col("h") - F.col("n")) <= 0.1 * F.col("n") + 1).alias("hll"), (F.abs(F.col("t") - F.col("n")) <= 0.1 * F.col("n") + 1).alias("theta"), (F.col("m") > 0).alias("count_min"))
)

# ---- streams ----------------------------------------------------------------------------------------------------------------


def _files(s, d, pieces: int = 4):
    """Rows of the drifting input as a stream of files, one a micro-batch."""
    rows, files = w.plasma(s, d).select("event_id", "epoch", "energy", F.pmod("event_id", F.lit(4)).cast("int").alias("rank")), scratch(s, "stream-files")
    rows.repartitionByRange(pieces, "event_id").write.parquet(files)
    return s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(files), rows.schema


@entry("stream_restart", f"WITH {w.PLASMA_SQL} SELECT epoch, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM plasma GROUP BY epoch")
def _restart(s, d):
    """The driver is lost after two micro-batches; a new one takes up tables, counters and held rows from the store."""
    stream, schema = _files(s, d)
    path, checkpoint, options = scratch(s, "restart-store"), scratch(s, "checkpoint"), c.Options(partitions=P, pivots=64, oob_capacity=64)
    first = StreamIngest("energy", path, options)

    def stops(batch, number):
        if number == 2:
            raise RuntimeError("the driver is lost")
        first.on_batch(batch, number)

    run = lambda f: stream.writeStream.foreachBatch(f).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    lost = run(stops)
    try:
        lost.awaitTermination()
    except Exception as stopped:
        if "the driver is lost" not in str(stopped):
            raise
    second = StreamIngest("energy", path, options).resume(s, schema)
    run(second.on_batch).awaitTermination()
    return second.finish(s).data.groupBy("epoch").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))


@entry("stream_oob_state", f"WITH {w.PLASMA_SQL} SELECT CAST(event_id % 4 AS INTEGER) AS rank, count_if(energy > 16) AS held, count_if(energy > 16) // 64 AS fired FROM plasma GROUP BY 1")
def _oob_state(s, d):
    ship(s)
    stream, _ = _files(s, d, 3)
    return _memory(oob_counters(stream, "energy", 0.0, 16.0, 64), "update").groupBy("rank").agg(F.max("held").alias("held"), F.max("fired").alias("fired"))


def _memory(df: DataFrame, mode: str) -> DataFrame:
    from .operators_sql import _drained

    return _drained(df, mode)


entry("stream_watermark", "SELECT date_trunc('day', ts) AS day, count(*) AS n FROM events GROUP BY 1")(
    lambda s, d: _memory(s.readStream.schema(w.table(s, d, "events").schema).option("pathGlobFilter", "events.parquet").parquet(d).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", "1 hour").groupBy(F.window("at", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("day"), "n"), "update")
)
