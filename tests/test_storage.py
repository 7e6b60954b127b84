"""Written tables and their folder."""

import os

import pytest

from boxmine import storage


def test_release_deletes_what_was_written(spark):
    df = storage.written(spark.range(3), "three")
    at = df.inputFiles()[0].removeprefix("file:").replace("///", "/").rsplit("/", 1)[0]
    assert df.count() == 3 and os.path.isdir(at)
    mine = {p: s for p, s in storage._OWN.items() if p.endswith(os.path.basename(at))}
    rest = {p: s for p, s in storage._OWN.items() if p not in mine}
    storage._OWN.clear()
    storage._OWN.update(mine)
    storage.release(spark)
    assert not os.path.exists(at) and not storage._OWN
    storage._OWN.update(rest)


def test_a_cluster_needs_a_shared_folder():
    class Context:
        master = "spark://somewhere:7077"
        getCheckpointDir = staticmethod(lambda: None)

    class Session:
        sparkContext = Context()

        class conf:
            get = staticmethod(lambda key, default: default)

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        storage.shared_dir(Session())
