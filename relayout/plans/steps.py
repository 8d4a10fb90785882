"""From an order to the list of steps: layouts, layout changes, products, and what is kept for use again."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Step:
    kind: str  # relayout, sparse, dense, activate, loss, gradient
    phase: str  # forward, backward
    layer: int
    width: int
    layout: str  # layout that it leaves: H or V
    keeps: str = ""  # name under which its result is kept
    uses: str = ""  # names of kept results that it reads


def build(order: str, widths: tuple[int, ...], *, memoize: bool = True, input_gradient: bool = True) -> list[Step]:
    """Steps of one pass. The changes of layout are those the cost rules charge; with ``input_gradient`` off, a first layer whose
    weight gradient needs no backward product ends there."""
    layers = len(widths) - 1
    forward, backward = order[:layers], order[layers:][::-1]
    steps: list[Step] = []
    layout = None

    def relayout(phase, layer, width, to):
        nonlocal layout
        if layout not in (None, to):
            steps.append(Step("relayout", phase, layer, width, to))
        layout = to

    for l in range(1, layers + 1):
        before, after = widths[l - 1], widths[l]
        if forward[l - 1] == "S":
            relayout("forward", l, before, "V")
            steps.append(Step("sparse", "forward", l, before, "V", keeps=f"T{l}" if memoize else ""))
            relayout("forward", l, before, "H")
            steps.append(Step("dense", "forward", l, after, "H"))
        else:
            relayout("forward", l, before, "H")
            steps.append(Step("dense", "forward", l, after, "H"))
            relayout("forward", l, after, "V")
            steps.append(Step("sparse", "forward", l, after, "V"))
        steps.append(Step("activate", "forward", l, after, layout, keeps=f"H{l}"))
    relayout("forward", layers, widths[-1], "H")
    steps.append(Step("loss", "forward", layers, widths[-1], "H", keeps=f"G{layers}"))
    for l in range(layers, 0, -1):
        before, after = widths[l - 1], widths[l]
        saved = forward[l - 1] == "S" and memoize
        if backward[l - 1] == "S":
            relayout("backward", l, after, "V")
            steps.append(Step("sparse", "backward", l, after, "V"))
            relayout("backward", l, after, "H")
            steps.append(Step("gradient", "backward", l, after, "H", keeps=f"Y{l}", uses=f"H{l - 1} AG{l}"))
            if l > 1 or input_gradient:
                steps.append(Step("dense", "backward", l, before, "H"))
        else:
            if saved:
                steps.append(Step("gradient", "backward", l, after, layout, keeps=f"Y{l}", uses=f"T{l} G{l}"))
            else:
                narrow = min(before, after)
                source = f"H{l - 1}" if before <= after else f"G{l}"
                for kind, to in (("relayout", "V"), ("sparse", "V"), ("relayout", "H")):
                    steps.append(Step(kind, "again", l, narrow, to, uses=source))
                steps.append(Step("gradient", "backward", l, after, "H", keeps=f"Y{l}", uses=f"{source} again"))
            if l == 1 and not input_gradient:
                continue
            relayout("backward", l, after, "H")
            steps.append(Step("dense", "backward", l, before, "H"))
            relayout("backward", l, before, "V")
            steps.append(Step("sparse", "backward", l, before, "V"))
        if l > 1:
            steps.append(Step("activate", "backward", l - 1, before, layout, keeps=f"G{l - 1}", uses=f"H{l - 1}"))
    return steps


def switched_columns(steps: list[Step]) -> int:
    return sum(s.width for s in steps if s.kind == "relayout")


def sparse_columns(steps: list[Step]) -> int:
    return sum(s.width for s in steps if s.kind == "sparse")
