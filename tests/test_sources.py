"""The classic file format: round trip, header only, truncated and foreign files; the grid source; optional HDF5."""

import io

import numpy as np
import pytest

from gridsubset.descriptors import rename
from gridsubset.sources import hdf5_tree
from gridsubset.sources.netcdf_classic import BadFile, NetcdfClassic, header, write


@pytest.fixture
def path(tmp_path):
    p = str(tmp_path / "a.nc")
    write(p, [("t", 3), ("x", 5)], {"temp": (["t", "x"], np.arange(15, dtype=np.float64) / 3), "level": (["x"], np.arange(5, dtype=np.int16))})
    return p


def test_header(path):
    with open(path, "rb") as f:
        h = header(f)
    assert h.dims == (("t", 3), ("x", 5)) and [v.name for v in h.variables] == ["temp", "level"] and h.shape(h.variable("temp")) == (3, 5)
    with pytest.raises(KeyError):
        h.variable("salt")


def test_round_trip(spark, path):
    spark.dataSource.register(NetcdfClassic)
    read = lambda v: spark.read.format("netcdf_classic").option("path", path).option("variable", v).option("slab", 4).load()
    assert [r.temp for r in read("temp").orderBy("pos").collect()] == [i / 3 for i in range(15)]
    assert dict(read("level").dtypes) == {"pos": "bigint", "level": "smallint"} and [r.level for r in read("level").orderBy("pos").collect()] == list(range(5))


def test_broken_files(spark, path, tmp_path):
    raw = open(path, "rb").read()
    for bad in (b"", b"CDF", b"HDF\x01" + raw[4:], raw[:40]):
        with pytest.raises(BadFile):
            header(io.BytesIO(bad))
    short = str(tmp_path / "short.nc")
    open(short, "wb").write(raw[:-20])
    spark.dataSource.register(NetcdfClassic)
    with pytest.raises(Exception, match="ends inside"):
        spark.read.format("netcdf_classic").option("path", short).option("variable", "level").load().collect()
        spark.read.format("netcdf_classic").option("path", short).option("variable", "temp").load().collect()


def test_vocabulary(spark):
    df = spark.createDataFrame([(1, 2, 3)], "variable int, dimension int, coordinate_variable int")
    assert rename(df, "hdf5").columns == ["dataset", "data_space", "dimension_scale"] and rename(rename(df, "hdf5"), "netcdf").columns == df.columns


@pytest.mark.skipif(not hdf5_tree.available(), reason="h5py is not installed")
def test_hdf5_tree(tmp_path):
    import h5py

    with h5py.File(tmp_path / "a.h5", "w") as f:
        f.create_dataset("g/h/salt", data=np.zeros((2, 3)))
    assert hdf5_tree.datasets(str(tmp_path / "a.h5")) == [("/g/h/salt", (2, 3), "float64")]
