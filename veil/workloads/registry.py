"""All queries of the engine by name, with their SQL."""

from __future__ import annotations

from veil.compact import Features
from veil.workloads import d19, extras, h22
from veil.workloads.tables import system

#: the cumulative ablation
ABLATION = {
    "ablation_all": Features(),
    "ablation_no_rewriting": Features(rewrite=False),
    "ablation_no_pipelining": Features(rewrite=False, pipeline=False),
    "ablation_no_integer_compression": Features(rewrite=False, pipeline=False, pfor=False),
    "ablation_no_range_folding": Features(rewrite=False, pipeline=False, pfor=False, fold=False),
}


def flagship(spark, sf_dir):
    """The pricing summary, encrypted."""
    return system(spark, sf_dir).run(h22.H["h1"][0])


def _suite() -> dict:
    return h22.H | d19.D


def queries() -> dict:
    out = {}
    for name, (q, _) in _suite().items():
        out[name] = lambda spark, sf_dir, q=q: system(spark, sf_dir).run(q)
    for name in ("h1", "h6", "h22"):
        out[f"plain_{name}"] = lambda spark, sf_dir, q=_suite()[name][0]: system(spark, sf_dir).plain(q)
    for name, features in ABLATION.items():
        out[name] = lambda spark, sf_dir, f=features: system(spark, sf_dir, features=f).run(h22.H["h1"][0])
    for scheme in ("asym", "switch"):
        out[f"{scheme}_split_h6"] = lambda spark, sf_dir, s=scheme: system(spark, sf_dir, s, paillier_bits=256).run(h22.H["h6"][0])
        out[f"{scheme}_split_d12"] = lambda spark, sf_dir, s=scheme: system(spark, sf_dir, s, paillier_bits=256).run(d19.D["d12"][0])
    return out | extras.QUERIES


def oracle_sql() -> dict[str, str]:
    out = {name: sql for name, (_, sql) in _suite().items()}
    out |= {f"plain_{n}": out[n] for n in ("h1", "h6", "h22")} | {n: out["h1"] for n in ABLATION}
    out |= {f"{s}_split_{n}": out[n] for s in ("asym", "switch") for n in ("h6", "d12")}
    return out | extras.SQL
