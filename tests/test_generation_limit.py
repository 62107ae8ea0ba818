import pytest

from patterngrow.plans.generations import GenerationDriver, Step
from patterngrow.sources.tables import shared_path


def test_tasks_left_at_the_last_generation_are_an_error(spark):
    start = spark.createDataFrame([(1,)], "x int")
    with pytest.raises(RuntimeError, match="max_generations"):
        GenerationDriver(spark, lambda gen, tasks: Step(tasks, tasks), shared_path(spark, "left"), 1).run(start)
    out, logs = GenerationDriver(spark, lambda gen, tasks: Step(tasks, tasks.where("x > 1")), shared_path(spark, "none"), 1).run(start)
    assert out.count() == 1 and len(logs) == 1
