import pytest

from patterngrow.config import MineConfig, MinSup


def test_options_are_checked():
    assert MineConfig(MinSup.count(1)).keying == "owner" and MineConfig(MinSup.count(1), keying="pair").keying == "pair"
    for wrong in ({"keying": "triple"}, {"decide": "never"}, {"rebuild": "no"}, {"prune": "some"}, {"k": 0}):
        with pytest.raises(ValueError):
            MineConfig(MinSup.count(1), **wrong)
