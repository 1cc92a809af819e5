import pytest

from edgemine.plans import metrics, schedule


@pytest.mark.parametrize("how", ["serial", "queue", "fixed", "static"])
def test_every_item_runs_once(how):
    seen = []

    def work(n):
        seen.append(n)
        return [2 * n, 2 * n + 1] if n < 32 else []

    assert schedule.run(None, [1], work, how, 3, 2 if how == "queue" else 1) == 63 and sorted(seen) == list(range(1, 64))


def test_errors_reach_the_caller():
    def work(n):
        if n == 5:
            raise RuntimeError("five")
        return [n + 1] if n < 9 else []

    for how in ("serial", "queue", "fixed", "static"):
        with pytest.raises(RuntimeError, match="five"):
            schedule.run(None, [1, 3], work, how, 2)


def test_recursion_demo():
    assert [schedule.queue_recursion_demo(n)[1] for n in range(1, 11)] == [1, 1, 2, 3, 5, 8, 13, 21, 34, 55]


#: Published speed-ups of two rows and of the slower mode.
PRINTED = {("compound", 50, "high"): [2.00, 4.64, 8.76, 16.56, 22.27, 21.03], ("compound", 100, "both"): [1.99, 3.69, 1.55, 0.29, 0.33], ("aviation", 1000, "high"): [8.06, 26.13, 25.65], ("aviation", 1750, "low"): [2.13]}


def test_published_speedups():
    for (g, f, m), printed in PRINTED.items():
        got = [metrics.speedup(metrics.SERIAL[g, f], s, metrics.READ[g]) for _, s in sorted(metrics.PUBLISHED[g, f, m].items())]
        assert got == pytest.approx(printed, abs=0.025)
    assert metrics.efficiency(22.27, 30) == pytest.approx(0.74, abs=0.005)
