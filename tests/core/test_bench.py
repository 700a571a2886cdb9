import pathlib


def test_both_builds_take_all_pois():
    source = pathlib.Path(__file__).parents[2].joinpath("bench.py").read_text()
    for propagation in ("capped", "full"):
        assert f'build_uniform(graph, pois, stride=c.STRIDE, cap=c.CAP, propagation="{propagation}")' in source
