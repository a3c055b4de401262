"""The driver's contract."""

import __spark_entry__ as entry_module


def test_entry(spark):
    rows = entry_module.entry(spark).collect()
    assert len(rows) == 1 and rows[0].top_sale > 0


def test_queries_and_oracles_match():
    names = entry_module.queries()
    assert set(entry_module.oracle_sql()) <= set(names)
    assert len(names) > 90


def test_engine_stands_alone(monkeypatch):
    monkeypatch.setattr(entry_module, "_has", lambda name: False)
    assert "sales_flagship" in entry_module.queries() and not any(n.startswith("op") for n in entry_module.queries())


def test_registered_oracles(spark, sf):
    """A sample of registered queries against DuckDB on the smallest tables."""
    import duckdb

    from peakcube.workloads import registry

    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    for name in ("cells_docs", "pyramid_parts_m2", "cover", "classify", "rmax_level_segments", "rmax_hybrid_user_day", "prefix_sum", "relprefix_update", "mixed", "probes_set", "topk_box", "slices_cube"):
        want = con.sql(registry.oracles()[name])
        got = registry.queries()[name](spark, sf).select(want.columns)
        assert sorted(map(str, map(tuple, got.collect()))) == sorted(map(str, want.fetchall())), name


def test_probes_of_equal_values(spark, sf, tmp_path):
    """Suppliers repeated with shifted keys: best-first's probes equal SQL where many cells hold the same value."""
    import duckdb

    from peakcube.workloads import registry

    con, name = duckdb.connect(), "probes_best"
    con.sql(f"COPY (SELECT t.* REPLACE (l_suppkey + 10 * i AS l_suppkey) FROM '{sf}/lineitem.parquet' t, range(6) r(i)) TO '{tmp_path}/lineitem.parquet' (FORMAT parquet)")
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path}/lineitem.parquet'")
    want = con.sql(registry.oracles()[name])
    got = registry.queries()[name](spark, str(tmp_path)).select(want.columns)
    assert sorted(map(tuple, got.collect())) == sorted(want.fetchall())


def test_models_read_a_table(spark, sf):
    """The models' columns equal the models, at parameters that a given table holds, and SQL."""
    import duckdb

    from peakcube.functions import model
    from peakcube.workloads import registry

    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    same = lambda got, want: got is None and want is None or abs(got - want) < 1e-8 * max(1, abs(want))
    for name in ("p_inside", "cost_bound", "k_bound", "raise_model", "naive_growth"):
        df = registry.queries()[name](spark, sf)
        assert any("lineitem" in f for f in df.inputFiles()), name
        rows = df.collect()
        want = con.sql(registry.oracles()[name])
        assert sorted(map(str, (tuple(r[c] for c in want.columns) for r in rows))) == sorted(map(str, want.fetchall())), name
        for r in rows:
            if name == "p_inside":
                assert same(r.p, model.p_inside(r.m, r.d)) and same(r.printed, model.p_inside(r.m, r.d, "as_printed"))
            elif name == "cost_bound":
                assert abs(r.bound - model.cost_bound(r.m, r.d, r.h, 0.1)) < 1e-6 * max(1, r.bound)
            elif name == "k_bound":
                assert abs((r.k or 0) - (model.k_bound(r.m, 2, 6, r.r, r.m) or 0)) < 1e-9
            elif name == "raise_model":
                assert same(r.corrected, model.raise_model(r.m, r.d)["corrected"])
            else:
                assert r.ratio == 2**r.d and r.boxes <= r.cells
