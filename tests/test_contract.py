"""The entry module, and queries beside their SQL on the smallest tables."""

import shutil
import subprocess
import sys
from pathlib import Path

import pytest

import __spark_entry__ as entry

from .compare import connect, same

SF = "/root/testdata/sf0.001"
CHOSEN = ["series_supplier_month_multi", "series_conversation_turns", "znorm_series", "align_split", "xcorr_lags", "sliding_joint_pairs", "sliding_split_pairs", "dist_dtw_joint_10", "dist_msm_split", "dist_lcss_split", "centroid_norm_grid", "objective_eq8", "cluster_uni", "cluster_joint", "cluster_grid", "kmeans_multi", "nn1_sliding_joint", "nmi", "friedman", "wilcoxon_ranks", "join_asof", "join_range", "agg_grouping_sets", "win_sessions", "set_except_all", "fn_array", "subquery_exists", "sql_udtf_xcorr", "eigen_uni", "spectral_uni", "cpca", "dba_clusters", "msm_subgradient", "fractional_clusters", "pam_swap", "graph_edges", "graph_kmeans", "features_kmeans", "fuzzy_step", "markov_field", "dct_kmeans", "init_hash", "cluster_trace", "cluster_converged", "cd_groups", "dist_fractional", "downsample_polyphase", "w04", "stream_session", "stream_dedup", "roundtrip_formats"]


@pytest.fixture(scope="module")
def con():
    return connect(SF)


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, con, name):
    assert same(entry.queries()[name](spark, SF).toPandas(), con.execute(entry.oracle_sql()[name]).df()) == ""


def test_entry(spark):
    assert entry.entry(spark).count() == 10
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_works_where_the_folders_are_deleted(tmp_path):
    root = Path(entry.__file__).parent
    copy = tmp_path / "copy"
    shutil.copytree(root, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__"))
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q) and len(q) > 200; print(*[n for n in q if n.startswith('op') or n == 'pipeline'])"], cwd=copy, capture_output=True, text=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": "", "HOME": str(tmp_path)})
    assert said.returncode == 0 and said.stdout.split() == [], said.stderr[-600:]


def test_other_missing_modules_are_not_swallowed(monkeypatch):
    for name in [m for m in sys.modules if m.startswith(("shapeclust.llm", "corpus_pipeline"))]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setitem(sys.modules, "xxhash", None)
    with pytest.raises(ModuleNotFoundError):
        entry.queries()


def test_works_without_the_training_data_folder(monkeypatch):
    for name in [m for m in sys.modules if m.startswith(("shapeclust.llm", "corpus_pipeline"))]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    names = entry.queries()
    assert "cluster_joint" in names and not any(n.startswith("op") for n in names) and "pipeline" not in names
