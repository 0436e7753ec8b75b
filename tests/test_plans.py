import pytest

from tessera.plans import code
from tessera.plans.verify import check_plan, expand_plan, expansion, noise_sharing


def thresholds(x, y, z):
    return {p: code.dual_fold(x, y, z, p).threshold for p in range(1, z)}


def test_every_small_plan_decodes():
    for x in range(1, 6):
        for y in range(1, 5):
            for z in range(1, 6):
                for plan in (code.single_fold(x, y, z), code.spread_code(x, y, z), code.uncoded(x, y, z), code.replicated(x, y, z, 2)):
                    assert check_plan(plan).ok, (plan.scheme, x, y, z)
                assert code.single_fold(x, y, z).threshold == x * y * z + z - 1
                assert code.spread_code(x, y, z).threshold == x * y * (2 * z - 1)
                if x * y % 2 == 0:
                    for cut in range(1, z):
                        plan = code.dual_fold(x, y, z, cut)
                        assert check_plan(plan).ok, (x, y, z, cut)
                        assert plan.threshold == x * y * z + z - 1 - min(cut, z - cut) * (x * y // 2 + 1)
                        assert plan.printed == plan.threshold - abs(z - 2 * cut)
                        if y % 2 == 0:
                            assert check_plan(code.dual_fold(x, y, z, cut, "columns")).ok


def test_worked_examples():
    one = expansion(code.single_fold(2, 1, 2))
    assert len(one) == 5 and set(one[1]) == {((0, 0), (0, 0)), ((0, 1), (1, 0))} and set(one[3]) == {((1, 0), (0, 0)), ((1, 1), (1, 0))}
    two = expansion(code.dual_fold(2, 1, 2))
    assert len(two) == 3 and set(two[0]) == set(one[1]) and set(two[2]) == set(one[3])
    assert set(two[1]) == {((0, 0), (1, 0)), ((1, 1), (0, 0)), ((1, 0), (1, 0)), ((0, 1), (0, 0))}


def test_balanced_exponents():
    x, y, z = 4, 3, 6
    plan = code.dual_fold(x, y, z)
    assert plan.threshold == 3 * x * y * z // 4 + z // 2 - 1
    for i in range(x // 2):
        for j in range(y):
            assert plan.targets[i, j] == 3 * z // 2 * (i * y + j) + z // 2 - 1
            assert plan.targets[x - 1 - i, y - 1 - j] == 3 * z // 2 * (i * y + j) + 3 * z // 2 - 1


@pytest.mark.parametrize(("z", "xy", "printed", "safe"), [(10, 4, [38, 37, 36, 35, 34], [46, 43, 40, 37, 34]), (10, 16, [152, 145, 138, 131, 124], [160, 151, 142, 133, 124]), (11, 4, [42, 41, 40, 39, 38], [51, 48, 45, 42, 39]), (11, 12, [126, 121, 116, 111, 106], [135, 128, 121, 114, 107])])
def test_threshold_curves(z, xy, printed, safe):
    plans = [code.dual_fold(2, xy // 2, z, p + 1) for p in range(5)]
    assert [p.printed for p in plans] == printed and [p.threshold for p in plans] == safe
    curve = thresholds(2, xy // 2, z)
    assert all(curve[c] == curve[z - c] for c in curve) and max(curve.values()) < code.single_fold(2, xy // 2, z).threshold


def test_the_symmetric_shift_only_fits_balanced_cuts():
    for x, y, z in [(2, 1, 3), (2, 2, 4), (4, 1, 5), (2, 3, 6)]:
        for cut in range(1, z):
            assert check_plan(code.dual_fold(x, y, z, cut, shift=2 * z - 2)).ok == (z == 2 * cut)


def test_degenerate_and_refused():
    assert code.dual_fold(3, 3, 4, 0).scheme == code.dual_fold(2, 2, 1).scheme == "single_fold"
    for bad in (lambda: code.dual_fold(3, 3, 2), lambda: code.dual_fold(2, 2, 4, 9), lambda: code.dual_fold(3, 2, 2, split="rows"), lambda: code.GridSpec(0, 1, 1), lambda: code.plan_by_name("none", 1, 1, 1)):
        with pytest.raises(ValueError):
            bad()
    assert code.target_choices(4) == [(0, 4), (1, 5), (2, 6), (3, None)]


def test_noise_meets(spark):
    assert max(noise_sharing(code.single_fold(3, 2, 4)).values()) == 2 and max(noise_sharing(code.dual_fold(4, 2, 4)).values()) == 4
    plan = code.dual_fold(3, 2, 3)
    table = {(r.exponent, (r.a_row, r.a_col), (r.b_row, r.b_col)): r.mult for r in expand_plan(spark, plan).collect()}
    assert table == {(e, a, b): n for e, c in expansion(plan).items() for (a, b), n in c.items()}
