"""Every workload on small tables: the rows it promises, and the behaviour they should show."""

import pytest
from conftest import SF

from blockgraph.plans import workloads

SMALL = {
    "W1": {"graphs": ("conv_chain", "web_links"), "hows": ("hash", "quantile")}, "W2": {"graphs": ("conv_chain",), "hows": ("hash",)}, "W3": {"graphs": ("conv_chain",), "hows": ("quantile",)},
    "W4": {"graphs": ("conv_chain",), "hows": ("hash",), "steps": (1, 3), "truth": 12}, "W5": {"graphs": ("web_links",), "hows": ("hash",), "steps": 2}, "W6": {"graphs": ("conv_chain",), "steps": 6},
    "W7": {"graphs": ("conv_chain",), "steps": 4}, "W8": {"graphs": ("conv_chain",), "hows": ("hash",), "steps": 2}, "W9": {"graphs": ("conv_chain",), "hows": ("hash",), "steps": 3, "coarsen_steps": 4, "every": 2},
    "W10": {"graphs": ("conv_chain",), "hows": ("hash",)}, "W11": {"graphs": ("conv_chain",), "steps": 2},
}


def test_every_workload_has_its_graphs():
    assert set(workloads.DEFAULTS) == set(workloads._RUN) == {f"W{i}" for i in range(1, 12)} == set(SMALL)
    assert workloads.DEFAULTS["W4"]["truth"] == 200 and workloads.DEFAULTS["W6"]["steps"] == 100


@pytest.mark.parametrize("wid", list(SMALL))
def test_workload_runs(spark, wid):
    rows = workloads.run_workload(wid, spark, SF, 3, **SMALL[wid])
    assert rows and all(r["workload"] == wid for r in rows)
    totals = {(r.get("method"), r["mode"]): r for r in rows if "total_s" in r}
    if wid == "W1":
        assert {r["directed"] for r in rows if r["graph"] == "web_links"} == {True, False}
        cut = {r["partitioning"]: r["ncut"] for r in rows if r["graph"] == "conv_chain"}
        assert cut["quantile"] < cut["hash"]
    if wid == "W2":
        assert totals["components", "block"]["msg_raw"] < totals["components", "vertex"]["msg_raw"]
        steps = [r for r in rows if r.get("report") == "superstep" and r["mode"] == "vertex"]
        assert sum(r["msg_raw"] for r in steps) == totals["components", "vertex"]["msg_raw"]
    if wid in ("W2", "W3", "W8"):
        assert {r["mode"] for r in rows if r.get("report") == "ratio"} == {"hybrid", "block"}
    if wid == "W4":
        for mode in ("vertex", "hybrid", "block"):
            errors = [r["mean_l1"] for r in rows if r["mode"] == mode]
            assert len(errors) == 2 and errors[0] > errors[1]
    if wid in ("W6", "W7"):
        assert totals["coarsening", "block"]["msg_network"] < totals["coarsening", "vertex"]["msg_network"]
        active = [r["active"] for r in rows if r.get("report") == "superstep" and r["mode"] == "block"]
        assert active == sorted(active, reverse=True) and all("seconds" in r for r in rows if r.get("report") == "superstep")
    if wid == "W9":
        assert all(r["same_result"] and r["ckpt_bytes"] > 0 for r in rows if "ckpt_s" in r)
        assert {(r["method"], r["mode"]) for r in rows if "ckpt_s" in r} == {("rank", m) for m in ("vertex", "hybrid", "block")} | {("coarsening", "vertex"), ("coarsening", "block")}
    if wid == "W10":
        assert {"pull_sync", "async_block", "star"} <= {r["mode"] for r in rows}
    if wid == "W11":
        assert all(0 < r["share"] < 1 for r in rows if "share" in r)
