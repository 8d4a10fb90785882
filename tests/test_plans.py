"""Golden numbers of the cost model: printed tables, printed misprints, derived sets."""

import pytest

from relayout.plans import costs, memory, orders, steps


def test_derived_cost_table_and_step_lists_agree():
    for widths in ((128, 128, 40), (602, 128, 41), (64, 16, 10), (100, 128, 47)):
        for number in range(16):
            order = orders.order_of(number)
            assert orders.order_id(order) == number
            c = costs.order_cost(order, widths)
            plan = steps.build(order, widths)
            assert (steps.switched_columns(plan), steps.sparse_columns(plan)) == (c.comm, c.sparse)


@pytest.mark.parametrize("name", costs.PUBLISHED)
def test_published_pareto_numbers(name):
    _, _, f, c, want = costs.PUBLISHED[name]
    found = [(o, k.comm, k.sparse) for o in orders.enumerate_orders(2) for k in [costs.order_cost(o, (f, 128, c))]]
    assert sorted(orders.order_id(o) for o, *_ in orders.pareto_of(found)) == want


def test_two_printed_cells_differ_from_the_rules():
    a, b, c = 602, 128, 41
    assert costs.order_cost(orders.order_of(13), (a, b, c)).comm == 2 * a + 2 * b + 4 * c  # printed with one a
    assert costs.order_cost(orders.order_of(15), (a, b, c)).sparse == a + 2 * b + c + b + c
    assert set(costs.PUBLISHED_MISPRINTS) == {13, 15}


@pytest.mark.parametrize("name", costs.PUBLISHED)
def test_published_memory(name):
    v, e, f, c, _ = costs.PUBLISHED[name]
    for r, printed in zip((1, 2, 4, 8), costs.PUBLISHED_MEMORY[name], strict=True):
        got = memory.worker_bytes(v, e, (f, 128, c), 8, r) / 1e6
        assert abs(got - printed) <= (60 if printed >= 1000 else 1.01)


def test_three_layer_sets():
    def ids(widths):
        return {o for o, *_ in orders.pareto_of([(o, k.comm, k.sparse) for o in orders.enumerate_orders(3) for k in [costs.order_cost(o, widths)]])}

    assert ids((128, 128, 128, 40)) == {"DSDSDS"}
    assert ids((128, 128, 128, 349)) == {"SDSDSD"}
    assert ids((602, 128, 128, 41)) == {"DSDSDS"}
    assert ids((128, 128, 128, 100)) == {"SDSDSD", "DSDSDS"}


def test_without_memory_sparse_first_orders_cost_more():
    assert costs.order_cost("DSDS", (602, 128, 41)).comm == 512
    plain = costs.order_cost("DSDS", (602, 128, 41), memoize=False)
    assert (plain.comm, plain.sparse) == (594, 553)


def test_replicas():
    assert memory.max_replicas(1000, 10**9, (16, 16, 4), 8, 1e6) == 1
    assert memory.max_replicas(1000, 1000, (16, 16, 4), 8, 1e9) == 8
    low = costs.order_cost("DSDS", (602, 128, 41))
    assert low.moved(800, 8) == 7 / 8 * 800 * low.comm
    assert low.moved(800, 8, 1) == 7 * 800 * low.sparse


def test_highlighted_path_uses_the_saved_product():
    plan = steps.build("DSDS", (8, 4, 3))
    assert any(s.kind == "gradient" and s.layer == 2 and "T2" in s.uses for s in plan)
    assert [s.kind for s in plan].count("relayout") == 4


def test_volume_curve_tends_to_a_constant():
    moved = [costs.order_cost("DSDS", (32, 16, 6)).moved(1000, p) for p in (2, 8, 64, 1024)]
    assert moved == sorted(moved) and moved[-1] < 64 * 1000
    sent = [costs.broadcast_volume((32, 16, 6), 1000, p) for p in (2, 3)]
    assert sent[1] == 2 * sent[0]
