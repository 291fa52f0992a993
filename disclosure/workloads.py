"""The experiment workloads W1-W12: their results, registered as queries, and timed grids over stored copies."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure import baselines, measures, synth
from disclosure.catalog import MetadataStore
from disclosure.choices import InternalChoices, MultiExternal, SingleExternal, to_multi_external, to_single_external
from disclosure.model import Condition, Policy, Principal, ProtectedTable, Rule
from disclosure.rewrite_case import protect
from disclosure.rewrite_outer import protect_query, protect_table
from disclosure.semantics import projection
from disclosure.session import EnforcedSession
from disclosure.sources import cluster
from disclosure.views import Views

WHO = Principal("bench", "bench")
ROWS = "workload string, variant string, point string, run int, elapsed_s double, cpu_s double, records_read long, bytes_read long, records_returned long, note string"


def bench_store(spark: SparkSession, source: Callable[[SparkSession], DataFrame], groups: dict[str, tuple[list[str], str | None]], hidden: tuple[str, ...], storage=None) -> tuple[MetadataStore, ProtectedTable]:
    """A policy over the benchmark relation: category -> (columns, choice column or None for unconditional)."""
    store = MetadataStore(spark)
    table = ProtectedTable("bench", ("unique2",), source, hidden, storage or InternalChoices())
    store.register_table(table)
    rules = tuple(Rule("bench", WHO.purpose, WHO.recipient, g, Condition("bench", c, "=", 1) if c else None) for g, (_, c) in groups.items())
    store.install_policy(Policy("bench", rules, {("bench", col): g for g, (cols, _) in groups.items() for col in cols}), check_key=False)
    return store, table


def choice_names(n: int = 5) -> tuple[str, ...]:
    return tuple(f"choice_{i}" for i in range(n))


def one_category(choice: str = "choice_4") -> dict[str, tuple[list[str], str | None]]:
    """All columns in one category with one choice; each column still has its own mask."""
    return {"all": (list(synth.BENCH_COLUMNS), choice)}


#: Column groups of the workloads with several categories, and their choices.
GROUPS = [(["unique1"], "choice_1"), (["onepercent", "tenpercent"], "choice_5"), (["twentypercent", "fiftypercent"], "choice_6"), (["stringu1", "stringu2"], "choice_7")]
KEYED = [["unique1"], ["onepercent"], ["tenpercent"], ["twentypercent"], ["fiftypercent"], ["stringu1"], ["stringu2"]]


def grouped(k: int, key_choice: str | None = None) -> dict[str, tuple[list[str], str | None]]:
    """The key alone plus `k` conditional categories; columns beyond them are unconditional."""
    parts = GROUPS[:k] if k <= 4 else [(c, f"choice_{(1, 5, 6, 7, 2, 3, 1)[i]}") for i, c in enumerate(KEYED[: k - 1])]
    used = {c for cols, _ in parts for c in cols}
    out = {"key": (["unique2"], key_choice)} | {f"g{i}": p for i, p in enumerate(parts)}
    rest = [c for c in synth.BENCH_COLUMNS[1:] if c not in used]
    return out | ({"rest": (rest, None)} if rest else {})


def bench_source(sf_dir: str, copies: int = 1, choices: int = 8) -> Callable[[SparkSession], DataFrame]:
    """The benchmark relation with independent choices: the last of eight are 10, 10 and 50 %."""

    def make(spark: SparkSession) -> DataFrame:
        df = synth.bench_rel(spark, sf_dir, copies, choices)
        own = {"choice_5": 10, "choice_6": 10, "choice_7": 50}
        return df.withColumns({c: synth.choice("unique2", int(c[-1]), p) for c, p in own.items() if c in df.columns and choices == 8})

    return make


# --- results of the workloads


def w1(spark: SparkSession, sf_dir: str, share: int) -> DataFrame:
    """Overhead query: a selection on a column without an index, every choice taken."""
    store, table = bench_store(spark, bench_source(sf_dir), one_category(), choice_names(8))
    return protect(table, WHO, store=store).where(F.col("unique1") * 100 < share * synth.order_count(spark, sf_dir))


def w3(spark: SparkSession, sf_dir: str, choice: int) -> DataFrame:
    store, table = bench_store(spark, bench_source(sf_dir), one_category(f"choice_{choice}"), choice_names(8))
    return protect(table, WHO, store=store)


def w4_table(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    """Table semantics whose key shows where any of k categories does."""
    groups = grouped(k, "key_choice")
    source = lambda s: bench_source(sf_dir)(s).withColumn("key_choice", F.greatest(*[F.col(c) for _, c in GROUPS[:k]]))
    store, table = bench_store(spark, source, groups, (*choice_names(8), "key_choice"))
    return protect(table, WHO, store=store)


def w4_query(spark: SparkSession, sf_dir: str, p: int) -> DataFrame:
    store, table = bench_store(spark, bench_source(sf_dir), grouped(4), choice_names(8))
    return projection(table, WHO, [c for cols, _ in GROUPS[:p] for c in cols], store=store, mode="auto")


def w5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A disjunction of two 10 % choices."""
    store, table = bench_store(spark, bench_source(sf_dir), grouped(4), choice_names(8))
    return projection(table, WHO, ["onepercent", "tenpercent", "twentypercent"], store=store, mode="prefilter")


def w6(spark: SparkSession, sf_dir: str, rewrite: str) -> DataFrame:
    """Two categories and one join: conditional projection against outer join."""
    store, table = bench_store(spark, bench_source(sf_dir), grouped(4), choice_names(8))
    wanted = ["unique1", "onepercent", "tenpercent"]
    if rewrite == "case":
        return projection(table, WHO, wanted, store=store, mode="prefilter")
    return protect_query(table, WHO, store=store, projected=wanted).select(*wanted)


def w9(spark: SparkSession, sf_dir: str, layout: str, choice: int = 2, share: int = 10) -> DataFrame:
    """Internal, multiple external, single external and folded choices under one application predicate."""
    n, key = choice_names(5), ("unique2",)
    ids = {c: i for i, c in enumerate(n)}
    whole = lambda s: synth.bench_rel(s, sf_dir)
    bare = lambda s: whole(s).drop(*n)
    storage = {
        "internal": None,
        "multi": MultiExternal(key, {c: (lambda c=c: to_multi_external(whole(spark), key, [c])[c]) for c in n}),
        "single": SingleExternal(key, lambda: to_single_external(whole(spark), key, list(n), ids), ids),
        "folded": SingleExternal(key, lambda: to_single_external(whole(spark), key, list(n), ids), ids, folded=True),
    }[layout]
    store, table = bench_store(spark, whole if storage is None else bare, one_category(f"choice_{choice}"), n if storage is None else (), storage)
    return protect(table, WHO, store=store).where(F.col("unique1") * 100 < share * synth.order_count(spark, sf_dir))


def w10(spark: SparkSession, sf_dir: str, width: int, choice: int = 1) -> DataFrame:
    """A relation with 50 or 100 choice columns, of which one is used."""
    store, table = bench_store(spark, lambda s: synth.bench_rel(s, sf_dir, 1, width), one_category(f"choice_{choice}"), choice_names(width))
    return protect(table, WHO, store=store)


def w11(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    """Outer-join recomposition with k conditional categories (k = 8: one for each data column, the key's included)."""
    store, table = bench_store(spark, bench_source(sf_dir), grouped(k, "choice_3"), choice_names(8))
    return protect_table(table, WHO, store=store)


# --- timed grids


def _timed(workload: str, variant: str, point: str, df: DataFrame, runs: int, note: str | None = None) -> list[tuple]:
    """One row a run: seconds; in the last, measured by runs of their own, CPU seconds, what was read, and for W4 what was returned."""
    rows = []
    for i in range(runs):
        at = measures.elapsed(df, runs=1, drop=0)
        facts = measures.io(df) if i == runs - 1 else {"cpu_s": 0.0, "records_read": 0, "bytes_read": 0}
        returned = df.count() if i == runs - 1 and workload == "W4" else 0
        rows.append((workload, variant, point, i, at, float(facts["cpu_s"]), int(facts["records_read"]), int(facts["bytes_read"]), returned, note))
    return rows


def _once(workload: str, variant: str, point: str, seconds: float, records: int = 0, size: int = 0, note: str | None = None) -> tuple:
    """A figure that is not a query's time."""
    return (workload, variant, point, 0, float(seconds), 0.0, int(records), int(size), 0, note)


def _written(spark: SparkSession, df: DataFrame, path: str, by: list[str] | None = None) -> Callable[[SparkSession], DataFrame]:
    cluster(df, by, path, files=8, rows_per_group=20_000) if by else df.repartition(8).write.mode("overwrite").parquet(path)
    return lambda s: s.read.parquet(path)


def overhead_grid(spark: SparkSession, sf_dir: str, folder: str, copies: int = 67, runs: int = 6) -> DataFrame:
    """One query raw and rewritten, every choice taken, by application selectivity. The first run of a point is warm-up."""
    plain = _written(spark, bench_source(sf_dir, copies)(spark), f"{folder}/plain")
    n = plain(spark).count()
    rows: list[tuple] = []
    store, table = bench_store(spark, plain, one_category(), choice_names(8))
    for share in (1, 10, 50, 100):
        test = F.col("unique1") * 100 < share * n
        rows += _timed("W1", "raw", f"a={share}", plain(spark).select(*synth.BENCH_COLUMNS).where(test), runs, f"{n} rows")
        rows += _timed("W1", "case", f"a={share}", protect(table, WHO, store=store).where(test), runs, f"{n} rows")
    return spark.createDataFrame(rows, ROWS)


def choice_grid(spark: SparkSession, sf_dir: str, folder: str, copies: int = 34, runs: int = 6) -> DataFrame:
    """By choice selectivity, over files in no order and laid out by the choice, raw, rewritten and stored."""
    plain = _written(spark, bench_source(sf_dir, copies)(spark), f"{folder}/plain")
    rows = _timed("W3", "raw", "-", plain(spark).select(*synth.BENCH_COLUMNS), runs)
    for i, p in enumerate(synth.PERCENT):
        clustered = _written(spark, plain(spark), f"{folder}/by{i}", [f"choice_{i}"])
        for variant, source in (("unclustered", plain), ("clustered", clustered)):
            s, t = bench_store(spark, source, one_category(f"choice_{i}"), choice_names(8))
            rows += _timed("W3", variant, f"s={p}", protect(t, WHO, store=s), runs)
        s, t = bench_store(spark, plain, one_category(f"choice_{i}"), choice_names(8))
        views, path = Views(s, spark), f"{folder}/view{i}"
        at = time.perf_counter()
        stored = views.materialize("bench", WHO, path)
        rows.append(_once("W8", "store", f"s={p}", time.perf_counter() - at, size=measures.bytes_of(spark, path)))
        rows += _timed("W8", "materialised", f"s={p}", stored, runs)
        at = time.perf_counter()
        views.refresh("bench", WHO)
        rows.append(_once("W8", "refresh", f"s={p}", time.perf_counter() - at, size=measures.bytes_of(spark, path)))
    rows.append(_once("W8", "base table", "-", 0, size=measures.bytes_of(spark, f"{folder}/plain")))
    both = _written(spark, plain(spark), f"{folder}/both", ["choice_5", "choice_6"])
    for variant, source in (("unclustered", plain), ("clustered", both)):
        s, t = bench_store(spark, source, grouped(4), choice_names(8))
        rows += _timed("W5", variant, "10|10", projection(t, WHO, ["onepercent", "tenpercent", "twentypercent"], store=s, mode="prefilter"), runs)
    return spark.createDataFrame(rows, ROWS)


#: Choices of W6: the share of each of two independent categories.
PAIRED = (1, 10, 50)


def paired_source(plain: Callable[[SparkSession], DataFrame]) -> Callable[[SparkSession], DataFrame]:
    """The relation with two further sets of choices, independent of each other, of 1, 10 and 50 %."""
    return lambda s: plain(s).withColumns({f"{side}_{p}": synth.choice("unique2", i, p) for i, side in ((1, "left"), (3, "right")) for p in PAIRED})


def paired(left: int, right: int) -> dict[str, tuple[list[str], str | None]]:
    """Two conditional categories beside an unconditional key."""
    return {"key": (["unique2"], None), "a": (["unique1", "stringu1"], f"left_{left}"), "b": (["onepercent", "stringu2"], f"right_{right}"), "rest": (["tenpercent", "twentypercent", "fiftypercent"], None)}


def rewrite_grid(spark: SparkSession, sf_dir: str, folder: str, copies: int = 7, runs: int = 6) -> DataFrame:
    """Semantics, rewrites, pulled-out predicates and application-level schemes."""
    plain = _written(spark, bench_source(sf_dir, copies)(spark), f"{folder}/plain")
    n = plain(spark).count()
    rows: list[tuple] = []
    shares = [synth.choice_share(c) for c in ("choice_1", "choice_5", "choice_6", "choice_7")]
    for k in (2, 3, 4):
        expected = f"effective selectivity {measures.effective_selectivity(shares[:k]):.4f}"
        keyed = lambda s, k=k: plain(s).withColumn("key_choice", F.greatest(*[F.col(c) for _, c in GROUPS[:k]]))
        laid = _written(spark, keyed(spark), f"{folder}/keyed{k}", ["key_choice"])
        s, t = bench_store(spark, laid, grouped(k, "key_choice"), (*choice_names(8), "key_choice"))
        rows += _timed("W4", "table", f"k={k}", protect(t, WHO, store=s), runs, expected)
    for p in (1, 2, 3, 4):
        wanted = [c for cols, _ in GROUPS[:p] for c in cols]
        laid = _written(spark, plain(spark), f"{folder}/laid{p}", [c for _, c in GROUPS[:p]])
        s, t = bench_store(spark, laid, grouped(4), choice_names(8))
        rows += _timed("W4", "query", f"p={p}", projection(t, WHO, wanted, store=s, mode="auto"), runs, f"effective selectivity {measures.effective_selectivity(shares[:p]):.4f}")
    hidden = (*choice_names(8), *[f"{side}_{p}" for side in ("left", "right") for p in PAIRED])
    pairs = _written(spark, paired_source(plain)(spark), f"{folder}/pairs")
    small = _written(spark, paired_source(bench_source(sf_dir))(spark), f"{folder}/small")
    rows_small = small(spark).count()
    wanted = ["unique1", "onepercent"]
    for a in PAIRED:
        for b in PAIRED:
            s, t = bench_store(spark, pairs, paired(a, b), hidden)
            rows += _timed("W6", "case", f"{a},{b}", projection(t, WHO, wanted, store=s, mode="prefilter"), runs)
            rows += _timed("W6", "outer", f"{a},{b}", protect_query(t, WHO, store=s, projected=wanted), runs)
            if a <= b and a * b <= 100:  # nested loops compare every pair of visible rows
                s, t = bench_store(spark, small, paired(a, b), hidden)
                rows += _timed("W6", "outer by OR", f"{a},{b}", protect_query(t, WHO, store=s, projected=wanted, key_match="any"), runs, f"{rows_small} rows")
    by_value = _written(spark, plain(spark), f"{folder}/by_value", ["unique1"])
    s, t = bench_store(spark, by_value, one_category("choice_2"), choice_names(8))
    for share in (1, 10, 50):
        text = f"select unique2, unique1, stringu1 from bench where unique1 < {share * n // 100}"
        for variant, pull in (("plain", False), ("pulled", True)):
            rows += _timed("W7b", variant, f"a={share}", EnforcedSession(spark, s, pull=pull).sql(text, principal=WHO), runs)
    s, t = bench_store(spark, plain, one_category("choice_2"), choice_names(8))
    test, names = F.col("unique1") * 10 < n, ["unique2", "unique1", "stringu1"]
    leaked = baselines.leaked_rows(t, WHO, test, "unique1", store=s).count()
    rows += _timed("W12", "enforced", "a=10", protect(t, WHO, store=s).where(test).select(*names), runs, "0 rows leaked")
    rows += _timed("W12", "mask after", "a=10", baselines.post_mask(t, WHO, test, names, store=s), runs, f"{leaked} rows leaked")
    outside = baselines.fetch_elsewhere(t, WHO, lambda f: f.unique1 * 10 < n, store=s).select(*names)
    rows += _timed("W12", "fetch all", "a=10", outside, runs, f"{protect(t, WHO, store=s).count()} rows moved")
    return spark.createDataFrame(rows, ROWS)


def rewrite_times(spark: SparkSession, sf_dir: str, folder: str, widths: tuple[int, ...] = (1, 8, 16, 32, 64), sizes: tuple[int, ...] = (1, 7, 67), runs: int = 6) -> DataFrame:
    """Seconds from text to plan for as many columns as categories, by rows of the relation; in a new session and a known one."""
    rows = []
    for copies in sizes:
        path = f"{folder}/keys{copies}"
        keys = synth.bench_rel(spark, sf_dir, copies).select("unique2", *choice_names(5))
        keys.write.mode("overwrite").parquet(path)
        for width in widths:
            data = [(F.col("unique2") + i).alias(f"v{i}") for i in range(width)]
            source = lambda s, data=data: s.read.schema(keys.schema).parquet(path).select("unique2", *choice_names(5), *data)
            groups = {"key": (["unique2"], None)} | {f"g{i}": ([f"v{i}"], f"choice_{i % 5}") for i in range(width)}
            store, _ = bench_store(spark, source, groups, choice_names(5))
            session = EnforcedSession(spark, store)
            for variant in ("new session", "known session"):
                took = []
                for _ in range(runs):
                    if variant == "new session":
                        session.close()
                    at = time.perf_counter()
                    session.sql("select * from bench", principal=WHO)
                    took.append(time.perf_counter() - at)
                rows.append(_once("W7", variant, f"columns={width},copies={copies}", sum(took[1:]) / (runs - 1)))
    return spark.createDataFrame(rows, ROWS)


def storage_grid(spark: SparkSession, sf_dir: str, folder: str, copies: int = 7, runs: int = 6) -> DataFrame:
    """W9-W11 on stored copies: choice layouts over choice and application selectivity, wide relations, numbers of categories."""
    names, key = choice_names(5), ("unique2",)
    ids = {c: i for i, c in enumerate(names)}
    plain = _written(spark, synth.bench_rel(spark, sf_dir, copies), f"{folder}/internal")
    n = plain(spark).count()
    bare = _written(spark, plain(spark).drop(*names), f"{folder}/bare")
    for c, df in to_multi_external(plain(spark), key, list(names)).items():
        df.write.mode("overwrite").parquet(f"{folder}/multi/{c}")
    to_single_external(plain(spark), key, list(names), ids).write.mode("overwrite").partitionBy("choice_id").parquet(f"{folder}/single")
    single = lambda: spark.read.parquet(f"{folder}/single")
    layouts = {
        "internal": (plain, names, None),
        "multi": (bare, (), MultiExternal(key, {c: (lambda c=c: spark.read.parquet(f"{folder}/multi/{c}")) for c in names})),
        "single": (bare, (), SingleExternal(key, single, ids)),
        "folded": (bare, (), SingleExternal(key, single, ids, folded=True)),
    }
    rows: list[tuple] = []
    for layout, (source, hidden, storage) in layouts.items():
        for i in (0, 1, 2, 3):
            store, table = bench_store(spark, source, one_category(f"choice_{i}"), hidden, storage)
            for share in (10, 100):
                df = protect(table, WHO, store=store).where(F.col("unique1") * 100 < share * n)
                rows += _timed("W9", layout, f"s={synth.PERCENT[i]},a={share}", df, runs)
    three = {"a": (["unique1", "stringu1"], "choice_1"), "b": (["onepercent", "tenpercent"], "choice_2"), "c": (["twentypercent", "fiftypercent", "stringu2"], "choice_3"), "key": (["unique2"], "choice_4")}
    for layout, (source, hidden, storage) in layouts.items():
        store, table = bench_store(spark, source, three, hidden, storage)
        rows += _timed("W9", layout, "four choices", protect(table, WHO, store=store), runs)
    rows += [_once("W9", layout, "bytes", 0, size=measures.bytes_of(spark, f"{folder}/{place}")) for layout, place in (("internal", "internal"), ("bare", "bare"), ("multi", "multi"), ("single", "single"))]
    for width in (50, 100):
        wide = _written(spark, synth.bench_rel(spark, sf_dir, copies, width), f"{folder}/wide{width}")
        for i in (0, 1, 2):
            store, table = bench_store(spark, wide, one_category(f"choice_{i}"), choice_names(width))
            rows += _timed("W10", f"internal{width}", f"s={synth.PERCENT[i]}", protect(table, WHO, store=store), runs)
            store, table = bench_store(spark, bare, one_category(f"choice_{i}"), (), layouts["multi"][2])
            rows += _timed("W10", f"multi{width}", f"s={synth.PERCENT[i]}", protect(table, WHO, store=store), runs)
    eight = _written(spark, bench_source(sf_dir, copies)(spark), f"{folder}/eight")
    for k in (1, 2, 4, 8):
        store, table = bench_store(spark, eight, grouped(k, "choice_3"), choice_names(8))
        rows += _timed("W11", "outer", f"k={k}", protect_table(table, WHO, store=store), runs)
        rows += _timed("W11", "case", f"k={k}", protect(table, WHO, store=store), runs)
    return spark.createDataFrame(rows, ROWS)
