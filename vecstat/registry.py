"""Methods by name: what is there, what it is for, and SQL registration of what SQL can call."""

from __future__ import annotations

import importlib
import inspect
from collections.abc import Callable

from pyspark.sql import SparkSession

VERSION = "0.1.0"
#: Dotted names of the public methods.
METHODS = {
    name.rsplit(".", 1)[1]: name
    for name in """vecstat.linalg.matrix.distance_matrix vecstat.linalg.matrix.covariance vecstat.linalg.matrix.solve vecstat.linalg.layouts.choose_layout
    vecstat.regress.ols.ols vecstat.regress.ols.ols_by vecstat.regress.ols.polyfit vecstat.regress.ols.trend_fit vecstat.regress.cg.conjugate_gradient vecstat.regress.cg.conjugate_gradient_table
    vecstat.regress.svm.svm_fit vecstat.regress.svm.svm_predict vecstat.regress.svm.logistic_fit vecstat.regress.svm.newton_cg
    vecstat.functionals.zscore.z_score vecstat.functionals.zscore.describe vecstat.functionals.mannwhitney.mann_whitney vecstat.functionals.mannwhitney.kruskal_wallis vecstat.functionals.ttest.t_test
    vecstat.functionals.llr.likelihood vecstat.functionals.llr.llr vecstat.functionals.llr.compare_models vecstat.functionals.multinomial.outcome_shares vecstat.functionals.multinomial.multinomial_llr
    vecstat.functionals.multinomial.g_test vecstat.functionals.multinomial.lift_test vecstat.functionals.abtest.ab_test vecstat.resample.bootstrap.bootstrap vecstat.resample.jackknife.jackknife
    vecstat.text.tfidf.tfidf vecstat.text.pairs.similar_pairs vecstat.text.pairs.all_pairs_sparse vecstat.graph.links.pagerank vecstat.graph.links.triangles vecstat.graph.links.clustering_coefficient
    vecstat.operators.joins.asof_join vecstat.operators.joins.interval_join vecstat.operators.sampling.hash_sample vecstat.online.running.running_mean vecstat.sources.external.quality_report""".split()
}


def method(name: str) -> Callable:
    module, _, attribute = METHODS[name].rpartition(".")
    return getattr(importlib.import_module(module), attribute)


def call(name: str, **params):
    """Runs a method by name with named parameters."""
    return method(name)(**params)


def describe_methods() -> list[tuple[str, str, str]]:
    """(name, signature, first line of its documentation)"""
    return [(n, str(inspect.signature(method(n))), (inspect.getdoc(method(n)) or "").split("\n")[0]) for n in sorted(METHODS)]


class RankTest:
    """The rank test over the rows of one partition: (sample, value) in, a row for each sample out."""

    def __init__(self):
        self.rows = []

    def eval(self, row):
        if row[0] is not None and row[1] is not None:
            self.rows.append((str(row[0]), float(row[1])))

    def terminate(self):
        from .functionals.mannwhitney import _test

        values, sums, n, totals, ties, i = sorted(self.rows, key=lambda r: r[1]), {}, {}, {}, 0.0, 0
        while i < len(values):
            j = i
            while j < len(values) and values[j][1] == values[i][1]:
                j += 1
            ties += (j - i) ** 3 - (j - i)
            for s, v in values[i:j]:
                sums[s] = sums.get(s, 0.0) + (i + j + 1) / 2
                n[s], totals[s] = n.get(s, 0) + 1, totals.get(s, 0.0) + v
            i = j
        for s in sorted(sums):
            _, _, _, avg, rank_sum, u, z, p, *_ = _test(s, "rest", n[s], len(values) - n[s], totals[s] / n[s], sums[s], ties, "two-sided", True, 0, ties > 0)
            yield s, n[s], avg, rank_sum, u, z, p


class Shred:
    """A row's text to the named pieces of it: (output, piece) for every match of a pattern."""

    def eval(self, text: str, output: str, pattern: str):
        import re

        for m in re.finditer(pattern, text or ""):
            yield output, m[1] if m.re.groups else m[0]


class UnnestMatrix:
    """A flat matrix of width k to its cells (i, j, v), zeros left out."""

    def eval(self, cells: list, k: int):
        for at, v in enumerate(cells or []):
            if v:
                yield at // k, at % k, float(v)


TABLE_FUNCTIONS = {
    "mann_whitney": (RankTest, "sample string, n long, avg double, rank_sum double, u double, z double, p double"),
    "shred": (Shred, "output string, piece string"),
    "unnest_matrix": (UnnestMatrix, "i int, j int, v double"),
}


def register_all(spark: SparkSession) -> list[str]:
    """Creates the SQL functions: vectors, placement and z-scores as inlined bodies, least squares as grouped
    aggregates, and the table functions, of which the rank test takes the rows of one partition."""
    from pyspark.sql.functions import udtf

    from .functionals.tails import norm_sf_sql
    from .linalg import vector
    from .regress import ols
    from .session import ship

    ship(spark)
    for name, (made, schema) in TABLE_FUNCTIONS.items():
        spark.udtf.register(name, udtf(made, returnType=schema))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION norm_sf(z DOUBLE) RETURNS DOUBLE RETURN {norm_sf_sql('z')}")
    return [*vector.register_sql(spark), "norm_sf", *ols.register_sql(spark), *TABLE_FUNCTIONS]
