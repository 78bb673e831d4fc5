import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from wayrank.session import local_session

    s = local_session(4, "4g")
    s.sparkContext.setCheckpointDir(str(tmp_path_factory.mktemp("checkpoints")))
    yield s
    s.stop()


@pytest.fixture(scope="session")
def sf():
    return SF


@pytest.fixture(scope="session")
def walks(spark):
    """Weighted samples and places of a small carrier."""
    from wayrank.operators import importance, workload
    from wayrank.session import checkpointed
    from wayrank.sources import carriers

    wp = checkpointed(importance.weigh(carriers.walk_user(spark, "/root/testdata/sf0.01").where("traj_id <= 40"), importance.Fixed()))
    return wp, checkpointed(workload.stop_queries(wp, 6, 3))
