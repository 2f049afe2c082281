import importlib
import sys

import pytest
from conftest import SMALL, duck_rows, rows

from vecbucket import catalog

QUICK = [
    "dense_codes", "sparse_codes_q50", "double_codes", "double_codes_independent", "double_codes_disjoint", "sign_double_codes", "cauchy_codes", "index_pairing", "candidates_double",
    "candidates_pairing_count", "rnn_double", "rnn_dense_series", "recall_by_family", "collision_table", "tables_for_recall", "double_bound_check", "hadamard_native",
    "coherence_check", "grid_table", "radius_calibration_image", "asof_snapshot", "interval_pairs", "cluster_near_dups", "report_cube", "recall_at_rank", "udtf_keys",
    "report_pivot", "grid_search_choice", "grid_range_join", "event_props_variant", "clip_counts", "params_source", "stream_late_rows", "stream_drop_repeats",
    "stream_tumbling_counts", "stream_session_counts", "stream_near_dups", "stream_range_search", "stream_interval_join",
]


def close(a, b) -> bool:
    if isinstance(a, float) and isinstance(b, (int, float)) or isinstance(b, float) and isinstance(a, int):
        return abs(a - b) <= 2e-6 * max(1, abs(a))
    return a == b


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, duck, name):
    got, want = rows(catalog.queries()[name](spark, SMALL)), duck_rows(duck, catalog.oracle_sql()[name])
    assert len(got) == len(want)
    assert all(close(x, y) for a, b in zip(got, want) for x, y in zip(a, b))


def test_late_rows_are_dropped(spark):
    days = {r.day.isoformat()[:10] for r in catalog.queries()["stream_late_rows"](spark, SMALL).collect()}
    assert days and not any(d < "2024-01-20" for d in days)


def test_every_query_has_a_name_and_most_have_sql():
    assert len(catalog.queries()) > 120
    assert len(catalog.oracle_sql()) > 100


def test_entry_module_works_without_the_training_data_package(monkeypatch):
    class Blocked:
        def find_spec(self, name, path=None, target=None):
            if name.startswith(("vecbucket.llm", "corpus_pipeline")):
                raise ModuleNotFoundError(f"No module named {name!r}", name=name)

    for name in [m for m in sys.modules if m.startswith(("vecbucket.llm", "corpus_pipeline", "__spark_entry__"))]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setattr(sys, "meta_path", [Blocked(), *sys.meta_path])
    entry = importlib.import_module("__spark_entry__")
    assert "rnn_double" in entry.queries() and not any(n.startswith("op") for n in entry.queries())
    sys.modules.pop("__spark_entry__")


def test_entry_runs(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).columns == ["qid", "id", "dist"]


def test_every_copy_is_a_member(spark, duck):
    got = rows(catalog.queries()["near_dup_members"](spark, SMALL))
    assert got == duck_rows(duck, catalog.oracle_sql()["near_dup_members"])
    assert len(got) == spark.read.parquet(f"{SMALL}/documents.parquet").count() and any(i != least for i, _, _, least in got)


def test_ml_minhash_links_against_brute_force(spark):
    from vecbucket.plans.surroundings import ml_minhash_links

    base = [f"w{i}" for i in range(40)]
    texts = [" ".join(base), " ".join(reversed(base)), " ".join(base[:39]), " ".join(base[:36]), " ".join(base[:20]), "", None, "other words", "other words"]
    found = {(r.id_a, r.id_b): r.dist for r in ml_minhash_links(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    sets = [set((t or "").split()) for t in texts]
    firsts = [i for i, s in enumerate(sets) if s and s not in sets[:i]]
    near = {(a, b): 1 - len(sets[a] & sets[b]) / len(sets[a] | sets[b]) for a in firsts for b in firsts if a < b}
    want = {p: d for p, d in near.items() if d <= 0.15} | {(0, 1): 0.0, (7, 8): 0.0}
    assert len(want) == 5 and found.keys() == want.keys() and all(abs(found[p] - want[p]) < 1e-9 for p in want)
