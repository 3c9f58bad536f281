from types import SimpleNamespace

import pytest

from graphlattice import storage


def _session(master, configured=None):
    return SimpleNamespace(conf=SimpleNamespace(get=lambda k, d=None: configured), sparkContext=SimpleNamespace(master=master, applicationId="app-x"))


def test_the_session_names_the_shared_folder():
    assert storage.shared_dir(_session("spark://h:7077", "hdfs://n/tmp/")) == "hdfs://n/tmp"


def test_no_machine_local_folder_on_a_cluster():
    for master in ("spark://h:7077", "yarn", "k8s://h", "local-cluster[2,1,1024]"):
        with pytest.raises(RuntimeError):
            storage.shared_dir(_session(master))
