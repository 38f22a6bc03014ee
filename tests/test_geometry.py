from hypothesis import given
from hypothesis import strategies as st

from isoband.functions import geometry as G
from isoband.functions.scores import Linear
from isoband.plans import planner

S = G.SCALE


def band(x, p):
    return min(((S - x) * p) // S, p - 1)


def zone(s, a, b, p_l, p_r):
    return min((((a + b) * S - s) * p_l) // (a * S), p_l + p_r - 1)


@given(st.integers(0, S), st.integers(0, S), st.integers(1, 40), st.sampled_from([(1, 1), (10, 1), (2, 1), (3, 5)]))
def test_a_result_lies_in_one_of_two_zones(x, y, t, weights):
    a, b = weights
    p_l, p_r = a * t, b * t
    assert zone(a * x + b * y, a, b, p_l, p_r) - band(x, p_l) - band(y, p_r) in (0, 1)


@given(st.integers(0, S), st.integers(1, 300))
def test_bands_are_closed_above(x, p):
    i = band(x, p)
    assert 0 <= i < p and x * p <= (p - i) * S and (i == p - 1 or x * p > (p - i - 1) * S)


def test_lines_cells_and_bounds():
    assert G.n_lines(4, 2) == 5 and G.n_zones(4, 2) == 6
    assert [len(G.cells_on_line(k, 4, 2)) for k in range(5)] == [1, 2, 2, 2, 1]
    # weights 2 and 1, four and two bands: zone 0 is (2.5, 3.0]
    assert G.line_bound(0, 2, 1, 4) == 2 * S + S // 2
    assert zone(3 * S, 2, 1, 4, 2) == 0 and zone(2 * S + S // 2, 2, 1, 4, 2) == 1


def test_columns_match_the_integer_rule(spark):
    rows = [(0, 0), (S, S), (S, 0), (400_000_000, 400_000_000), (1, S - 1), (123_456_789, 987_654_321)]
    from pyspark.sql import functions as F

    df = spark.createDataFrame(rows, "x long, y long")
    out = df.select("x", "y", G.band(F.col("x"), 7).alias("b"), G.zone(F.col("x") * 2 + F.col("y"), 2, 1, 14, 7).alias("z"), G.floor_div(F.col("x") - F.col("y"), 7).alias("d")).collect()
    for r in out:
        assert (r.b, r.z, r.d) == (band(r.x, 7), zone(2 * r.x + r.y, 2, 1, 14, 7), (r.x - r.y) // 7)


def test_weights():
    assert Linear.of(0.5, 1) == Linear(1, 2, 2)
    plain, flip_l, flip_r, offset = Linear(-3, 2).canonical()
    assert (plain, flip_l, flip_r, offset) == (Linear(3, 2), True, False, -3 * S)


def test_bands_for_an_order_error():
    for weights, bands in (((1, 1), (200, 200)), ((10, 1), (2000, 200))):
        p = planner.bands_for_epsilon(*weights, 0.01)
        assert (p.p_l, p.p_r) == bands and abs(p.width - 0.005) < 1e-12
    assert planner.bands_for_epsilon(1, 1, 0.01, tight=True).p_l == 100


def test_first_response_inequality_is_tight():
    args = ((1e-4, 2e-4, 1e-4), 0.001, 60_000, 15_000, 1, 1, 1)
    rho = planner.rho_for_first(0.5, *args)
    assert planner.first_cost(rho, *args) <= 0.5 < planner.first_cost(rho * 1.01, *args)
    assert planner.rho_for_first(1e9, *args) == 1.0


def test_line_groups_cover_every_line_once():
    for grouping in ("geometric", "fixed", "all"):
        groups = planner.line_groups(399, grouping)
        assert [k for a, b in groups for k in range(a, b + 1)] == list(range(399))
    assert len(planner.line_groups(399)) < 12
