import pytest

from spectra import catalog
from spectra.plans import cost, digits, measures, planner


def test_digit_example_stage_by_stage():
    plan = digits.plan_digits(8, 7, 6, 9)
    assert [list(s.perm) for s in plan] == catalog.DIGIT_EXAMPLE
    assert [s.space for s in plan] == ["external1", "memory1", "memory2", "external2", "memory1", "memory2", "external1"]
    assert digits.legal(plan, 6, 9) and digits.passes_of(plan) == 2
    assert all(digits.address(plan[-1].perm, i) == i // 256 + 128 * (i % 256) for i in range(0, 1 << 15, 37))


def test_digit_example_in_one_pass():
    plan = digits.plan_digits(8, 7, 5, 10)
    assert digits.passes_of(plan) == 1 and digits.legal(plan, 5, 10)


@pytest.mark.parametrize("p,q,b,m", [(4, 4, 2, 4), (5, 4, 3, 5), (8, 8, 4, 5), (6, 9, 3, 6), (3, 8, 2, 3), (10, 10, 5, 7)])
def test_digit_plans_end_in_the_transpose(p, q, b, m):
    plan = digits.plan_digits(p, q, b, m)
    assert plan[-1].perm == digits.target_digits(p, q) and digits.legal(plan, b, m)
    assert digits.passes_of(plan) == digits.pass_count(p, q, b, m)


def test_scratch_tables():
    assert {m: cost.table_scratch(m) for m in range(16, 23)} == catalog.SCRATCH_MINIMAL
    assert {m: cost.table_scratch(m, cap_rows=True) for m in range(16, 23)} == catalog.SCRATCH_TWO_PASS


def test_largest():
    assert cost.max_m(33_000_000, 1 << 28) == 27


@pytest.mark.parametrize("m,seconds,rate", catalog.RATES_A + catalog.RATES_B + catalog.RATES_TWO_PASS)
def test_rates(m, seconds, rate):
    assert measures.mflops(m, seconds) == pytest.approx(rate, rel=0.00006 / seconds + 0.002)


def test_speedups():
    one = {m: r for m, _, r in catalog.RATES_B}
    assert all(round(r / one[m], 3) == x for m, _, r, x in catalog.RATES_EIGHT)


def test_factors_and_levels():
    assert planner.choose_factors(1 << 15) == (256, 128) and planner.choose_factors(997) == (997, 1)
    assert planner.choose_factors(60_000) == (250, 240)
    assert len(planner.choose_levels(1 << 20)) == 2
    deep = planner.choose_levels(1 << 42)
    assert len(deep) == 3 and deep[0] * deep[1] * deep[2] == 1 << 42
    with pytest.raises(ValueError):
        planner.plan_transform(16, n1=3, n2=5)


def test_plans():
    plan = planner.plan_transform(1 << 20, "two_pass")
    assert plan.task_bytes <= planner.TASK_BYTES and plan.inverse().sign == 1 and plan.inverse().scale
    assert planner.choose_method(512) == "library" and planner.choose_method(1 << 24) == "two_pass"
    assert planner.choose_method(1 << 24, physical=True, scratch_set=False) == "minimal_scratch"
