"""Plans as table functions for SQL users."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from cubeforge.plans.chains import chain_cover, chain_order
from cubeforge.plans.lattice import Lattice


class _Chains:
    def eval(self, dims: str):
        names = [d.strip() for d in dims.split(",") if d.strip()]
        for chain in chain_cover(names):
            yield ">".join("".join(sorted(n)) or "-" for n in chain), "".join(chain_order(chain, names))


class _Lattice:
    def eval(self, k: int):
        lattice = Lattice(k)
        for g in lattice.nodes:
            yield g, lattice.width(g)


def register_udtfs(spark: SparkSession) -> None:
    """cube_chains('A,B,C') -> (chain, sort_order); cube_lattice(k) -> (gid, width)."""
    spark.udtf.register("cube_chains", udtf(_Chains, returnType="chain string, sort_order string"))
    spark.udtf.register("cube_lattice", udtf(_Lattice, returnType="gid long, width long"))
