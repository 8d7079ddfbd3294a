import os

from propbounds.operators.components import min_label_components, star_components
from propbounds.plans import scratch


def test_tables_are_written_once_and_dropped(spark):
    kept = scratch.stored(spark.range(5), "probe")
    assert kept.count() == 5 and scratch._WRITTEN
    path = scratch._WRITTEN[-1].removeprefix("file:")
    assert os.path.isdir(path)
    scratch.remove(spark, scratch._WRITTEN.pop())
    assert not os.path.exists(path)


def test_rounds_keep_the_last_two(spark):
    rounds = scratch.Rounds(spark, "probe")
    for _ in range(4):
        rounds.keep(spark.range(1))
    assert sorted(os.listdir(rounds.base.removeprefix("file:"))) == ["3", "4"]


def test_component_methods_agree_on_numbers(spark):
    edges = spark.createDataFrame([(1, 2), (3, 2), (9, 8), (5, 5)], "a long, b long")
    want = [(1, 1), (2, 1), (3, 1), (8, 8), (9, 8)]
    assert sorted(map(tuple, star_components(edges).collect())) == want
    assert sorted(map(tuple, min_label_components(edges).collect())) == want


def test_no_machine_local_folder_on_a_cluster():
    import pytest

    class Conf:
        def get(self, *_):
            return None

    class Context:
        master = "spark://somewhere:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        conf, sparkContext = Conf(), Context()

    from propbounds.plans.scratch import checkpoint_dir

    with pytest.raises(ValueError):
        checkpoint_dir(Session())
