"""Where scratch tables go when the session names no folder."""
from types import SimpleNamespace

import pytest

from runwise.session import scratch_root


class FixedConf:
    """Settings of a started session: they can be read, not changed."""

    def __init__(self, **values):
        self.values = {k.replace("_", "."): v for k, v in values.items()}

    def get(self, key, default=None):
        return self.values.get(key, default)

    def set(self, key, value):
        raise AssertionError(f"{key} is fixed")


def session(master, **values):
    return SimpleNamespace(conf=FixedConf(**values), sparkContext=SimpleNamespace(master=master))


def test_named_folder_is_used():
    assert scratch_root(session("spark://m:7077", spark_checkpoint_dir="file:///shared")) == "file:///shared"


def test_unset_on_a_cluster_goes_to_the_warehouse():
    assert scratch_root(session("spark://m:7077", **{"spark_sql_warehouse_dir": "hdfs://w/"})) == "hdfs://w/_scratch"


@pytest.mark.parametrize("master", ["local[2]", "local"])
def test_unset_locally_is_one_folder_per_application(master):
    s = session(master)
    assert scratch_root(s) == scratch_root(s) != scratch_root(session(master))
