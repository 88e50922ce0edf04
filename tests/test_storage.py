"""Where tables are stored, and that they can be cleared."""

from types import SimpleNamespace
from unittest.mock import MagicMock

import pytest

from foldgraph import storage


def test_no_local_folder_on_a_cluster():
    context = MagicMock(master="local-cluster[3,2,1024]")
    context.getConf().get.return_value = None
    context._jsc.sc().getCheckpointDir().isDefined.return_value = False
    session = SimpleNamespace(sparkContext=context, conf=SimpleNamespace(get=lambda name, default: default))
    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        storage.scratch(session)
    context.setCheckpointDir.assert_not_called()


def test_tables_of_the_application_are_cleared(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(storage, "scratch", lambda _: f"file://{tmp_path}")
    monkeypatch.setattr(storage, "_KEPT", {(spark.sparkContext.applicationId, "d", "n", ()): ("p", None), ("other", "d", "n", ()): ("p", None)})
    df = storage.stored(spark.range(10))
    assert df.count() == 10 and list(tmp_path.rglob("*.parquet"))
    storage.clear(spark)
    assert [k[0] for k in storage._KEPT] == ["other"]
    assert not list(tmp_path.rglob("*.parquet"))
