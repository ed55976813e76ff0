"""The experiments: methods against each other over workloads, lengths, selectivities and cases."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.operators.blocks import match_blocks
from undertow.operators.boxes import tune_eps_hat
from undertow.operators.index import build_box_index, build_point_index, pack_nodes
from undertow.operators.match import QuerySet, ddm_candidates, match_ddm, match_scan, match_sdm, verify
from undertow.plans.calibrate import draw_queries, exact_eps2_many, slices
from undertow.plans.counting import block_costs
from undertow.plans.metrics import degradation, files_bytes, index_pages, timed, transform_counts
from undertow.session import materialise
from undertow.sources.chunks import Sequences, write_chunks
from undertow.sources.sequences import WORKLOADS

W_DDM, W_SDM = 256, 512


@dataclass
class Case:
    """Cases of the comparison: A is Haar with equal space, B Fourier with equal space, C an estimated tolerance of
    0.25. Equal space means boxes of about one DDM window's points, fixed or greedy."""

    name: str
    kind: str
    boxing: str  # fixed, tuned or quarter


CASES = {"A_fixed": Case("A_fixed", "haar", "fixed"), "A": Case("A", "haar", "tuned"), "B": Case("B", "dft", "tuned"), "B_sym": Case("B_sym", "dft_sym", "tuned"), "C": Case("C", "haar", "quarter"), "C_dft": Case("C_dft", "dft", "quarter")}


def indexes(seqs: Sequences, case: Case, w_ddm: int = W_DDM, w_sdm: int = W_SDM) -> tuple[DataFrame, DataFrame, FeatureSpec, FeatureSpec, dict[str, float]]:
    """Both methods' written indexes, their feature maps, and the seconds that each took to build."""
    a, b = FeatureSpec(case.kind, w_ddm), FeatureSpec(case.kind, w_sdm)
    eps_hat = None if case.boxing == "fixed" else 0.25 if case.boxing == "quarter" else tune_eps_hat(seqs, b, w_ddm)
    made = {}
    seconds = {}
    for name, build in (("ddm", lambda: build_point_index(seqs, a)), ("sdm", lambda: build_box_index(seqs, b, fixed=w_ddm if eps_hat is None else None, eps_hat=eps_hat))):
        def write(name=name, build=build) -> DataFrame:
            made[name] = materialise(build(), f"index-{name}")
            return made[name]

        seconds[name] = timed(write)[0]
    return made["ddm"], made["sdm"], a, b, seconds


LENGTHS = (512, 768, 1024)
SHARES = (1e-5, 1e-4, 1e-3, 1e-2, 1e-1)
TEN = tuple(range(10))


def settings(seqs: Sequences, lengths: tuple[int, ...] = LENGTHS, shares: tuple[float, ...] = SHARES, js: tuple[int, ...] = TEN) -> dict[tuple[int, float], QuerySet]:
    """The queries of each setting (length, selectivity), named ``length-j@selectivity``. A selectivity that rounds to no
    slice at all cannot be had."""

    def of(length: int) -> dict[tuple[int, float], QuerySet]:
        out, total = {}, slices(seqs, length)
        mine = [s for s in shares if s * total >= 0.5]
        if mine:
            for s, drawn in zip(mine, exact_eps2_many(seqs, draw_queries(seqs, length, js), mine), strict=True):
                named = {f"{q}@{s:g}": q for q in drawn.values}
                out[length, s] = QuerySet({n: drawn.values[q] for n, q in named.items()}, {n: drawn.eps2[q] for n, q in named.items()})
        return out

    with ThreadPoolExecutor(len(lengths)) as pool:  # one length's scans fill the cores that another's leave
        return {k: x for sets in pool.map(inheritable_thread_target(seqs.sparkSession)(of), lengths) for k, x in sets.items()}


def together(sets: dict[tuple[int, float], QuerySet]) -> QuerySet:
    """All settings as one query set, so that a method answers them in one job."""
    values, eps2 = {}, {}
    for q in sets.values():
        values |= q.values
        eps2 |= q.eps2
    return QuerySet(values, eps2)


def costs(seqs: Sequences, sets: dict[tuple[int, float], QuerySet], point: DataFrame, box: DataFrame, a: FeatureSpec, b: FeatureSpec, index_nodes: bool = True) -> DataFrame:
    """``qid, l, s, ddm_raw, ddm, ddm_data, ddm_index, sdm_...``: raw and distinct candidates, data pages and index
    pages of both methods for every query."""
    spark, queries = seqs.sparkSession, together(sets)
    out = spark.createDataFrame([(q, length, s) for (length, s), x in sets.items() for q in x.values], "qid string, l int, s double")
    for method, index, spec in (("ddm", point, a), ("sdm", box, b)):
        told = [block_costs(seqs, index, queries, spec, method).toDF("qid", f"{method}_raw", method, f"{method}_data")]
        if index_nodes:
            tree = materialise(pack_nodes(index, spec), "tree")
            told.append(index_pages(tree, spec, queries, method).toDF("qid", f"{method}_index"))
        for t in told:
            out = out.join(t, "qid", "left")
    return out.fillna(0)


def compare(spark: SparkSession, sf_dir: str, workloads: tuple[str, ...] = ("balance", "walk", "periodic"), case: str = "A", lengths: tuple[int, ...] = LENGTHS, shares: tuple[float, ...] = SHARES, js: tuple[int, ...] = TEN) -> DataFrame:
    """``workload, case_id, l, s`` and, as means over the ten queries, the baseline's share of the proposed method's
    cost: ``raw, candidates, pages``; above 1 the disjoint-data matcher is better. ``share_lost`` and ``times_worse``
    say how much worse it has become in candidates, both ways."""
    out = None
    for workload in workloads:
        seqs = write_chunks(WORKLOADS[workload](spark, sf_dir))
        point, box, a, b, _ = indexes(seqs, CASES[case])
        rows = costs(seqs, settings(seqs, lengths, shares, js), point, box, a, b)
        means = rows.groupBy("l", "s").agg(*[F.avg(c).alias(c) for c in rows.columns if c not in ("qid", "l", "s")])
        ratio = lambda x, y: F.col(x) / F.greatest(F.col(y), F.lit(1.0))
        pages = (F.col("sdm_data") + F.col("sdm_index")) / F.greatest(F.col("ddm_data") + F.col("ddm_index"), F.lit(1.0))
        mine = means.select(F.lit(workload).alias("workload"), F.lit(case).alias("case_id"), "l", "s", ratio("sdm_raw", "ddm_raw").alias("raw"), ratio("sdm", "ddm").alias("candidates"), pages.alias("pages"))
        out = mine if out is None else out.unionByName(mine)
    return out.select("*", *degradation(F.col("candidates")))


def race(spark: SparkSession, sf_dir: str, workload: str, case: str = "A", lengths: tuple[int, ...] = LENGTHS, shares: tuple[float, ...] = SHARES, js: tuple[int, ...] = TEN, repeats: int = 1) -> DataFrame:
    """``workload, case_id, l, s, ddm_point, ddm_box, sdm, scan, ratio``: seconds of each method on the same sequence,
    queries and tolerances, and the baseline's over the faster form of the proposed. Chunks, indexes and tolerances are
    written before; one run of each method goes ahead of the clock."""
    seqs = write_chunks(WORKLOADS[workload](spark, sf_dir))
    point, box, a, b, _ = indexes(seqs, CASES[case])
    runs = {
        "ddm_point": lambda q: match_blocks(seqs, point, q, a, "ddm"),
        "ddm_box": lambda q: match_blocks(seqs, point, q, a, "ddm", 1),
        "sdm": lambda q: match_blocks(seqs, box, q, b, "sdm"),
        "scan": lambda q: match_scan(seqs, q),
    }
    rows, warm = [], False
    for (length, s), queries in settings(seqs, lengths, shares, js).items():
        if not warm:
            for run in runs.values():
                run(queries).count()
            warm = True
        taken = {name: timed(lambda: run(queries), repeats)[0] for name, run in runs.items()}  # noqa: B023
        rows.append((workload, case, length, s, *taken.values(), taken["sdm"] / min(taken["ddm_point"], taken["ddm_box"])))
    return spark.createDataFrame(rows, "workload string, case_id string, l int, s double, " + ", ".join(f"{n} double" for n in (*runs, "ratio")))


def build_costs(spark: SparkSession, sf_dir: str, workloads: tuple[str, ...] = ("balance", "walk", "periodic"), cases: tuple[str, ...] = ("A", "B", "C")) -> DataFrame:
    """``workload, case_id``, the seconds of each method's index build and their ratio, the records, the bytes of the
    written files and their ratio, the feature transforms, and the points of a box on average."""
    rows = []
    for workload in workloads:
        seqs = write_chunks(WORKLOADS[workload](spark, sf_dir))
        build_point_index(seqs, FeatureSpec("haar", W_DDM)).count()  # workers are up before the clock runs
        for case in cases:
            point, box, _, _, seconds = indexes(seqs, CASES[case])
            transforms = transform_counts(seqs, W_DDM, W_SDM).first()
            mean = box.agg(F.avg(F.col("end_off") - F.col("start_off") + 1)).first()[0]
            space = [files_bytes(x) for x in (point, box)]
            rows.append((workload, case, seconds["ddm"], seconds["sdm"], seconds["sdm"] / seconds["ddm"], point.count(), box.count(), *space, space[1] / max(1, space[0]), transforms["ddm"], transforms["sdm"], mean))
    return spark.createDataFrame(rows, "workload string, case_id string, ddm_seconds double, sdm_seconds double, seconds_ratio double, ddm_records bigint, sdm_records bigint, ddm_bytes bigint, sdm_bytes bigint, bytes_ratio double, ddm_transforms bigint, sdm_transforms bigint, points_per_box double")


def box_count_ablation(spark: SparkSession, sf_dir: str, workload: str, counts: tuple[int, ...] = (1, 2, 4, 8), length: int = 1024, share: float = 1e-3) -> DataFrame:
    """``boxes, hits, candidates, seconds`` of box probes with 1 to 8 boxes for each query."""
    from undertow.operators.match import probe_boxes

    seqs = write_chunks(WORKLOADS[workload](spark, sf_dir))
    spec = FeatureSpec("haar", W_DDM)
    index = materialise(build_point_index(seqs, spec), "index")
    queries = exact_eps2_many(seqs, draw_queries(seqs, length), [share])[0]
    rows = []
    for n in counts:
        hits, passed = probe_boxes(index, spec, queries, n)
        rows.append((n, hits.count(), passed.count(), timed(lambda: verify(ddm_candidates(seqs, index, queries, spec, n), seqs, queries))[0]))  # noqa: B023
    return spark.createDataFrame(rows, "boxes int, hits bigint, candidates bigint, seconds double")
