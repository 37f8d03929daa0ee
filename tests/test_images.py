import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from lazyagg import registry
from oracle import compare


@pytest.fixture(scope="module")
def many(tmp_path_factory):
    """More hashes than clusters of 32 would hold: copies of one hash, near ones, an id that comes twice; nulls only in the first table."""
    r, paths = np.random.default_rng(5), []
    x = r.normal(size=(2300, 64))
    x[100:160] = x[100]
    x[200:300] = x[200] * r.choice([1, 1, 1, -1], (100, 64))
    for nulls in (True, False):
        rows, ids = x.tolist(), [*range(2299), 1000]
        if nulls:
            rows[7], ids[9] = None, None
        paths.append(str(tmp_path_factory.mktemp("images")))
        pq.write_table(pa.table({"vec_id": pa.array(ids, pa.int64()), "embedding": pa.array(rows, pa.list_(pa.float32()))}), f"{paths[-1]}/embeddings.parquet")
    return paths


def same(spark, path, name):
    import duckdb

    c = duckdb.connect()
    c.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{path}/embeddings.parquet'")
    return compare(registry.QUERIES[name](spark, path), c, registry.ORACLES[name]) == ""


@pytest.mark.parametrize("name", ["ph_nearest", "ph_nearest_tree", "ph_nearest_rotated"])
@pytest.mark.parametrize("tile", [1 << 15, 20])
def test_larger_tables_keep_their_clusters(spark, many, name, tile, monkeypatch):
    monkeypatch.setattr("lazyagg.workloads.images.TILE", tile)
    assert same(spark, many[0], name)


def test_recall_of_larger_tables(spark, many):
    assert same(spark, many[1], "ph_recall")
