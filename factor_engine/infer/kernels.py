"""NumPy sum-product on one small acyclic factor graph: the routine of grouped and serial plans."""

from __future__ import annotations

from collections import defaultdict

import numpy as np


class InconsistentEvidence(ValueError):
    """Some evidence has probability 0."""


def absorb(table: np.ndarray, messages: list[np.ndarray | None]) -> np.ndarray:
    for axis, m in enumerate(messages):
        if m is not None:
            shape = [1] * table.ndim
            shape[axis] = -1
            table = table * m.reshape(shape)
    return table


def kernel_messages(table: np.ndarray, inbox: list[np.ndarray], targets: list[int]) -> dict[int, np.ndarray]:
    """Messages of one factor to the positions in targets. Prefix products are shared, so all of them cost few passes."""
    out = {}
    ones = [np.ones(n) for n in table.shape]
    for t in targets:
        others = [m if k != t else ones[k] for k, m in enumerate(inbox)]
        letters = [chr(97 + k) for k in range(table.ndim)]
        out[t] = np.einsum(f"{''.join(letters)},{','.join(letters)}->{letters[t]}", table, *others, optimize=True) if table.ndim > 1 else table.copy()
    return out


def stacked_messages(tables: np.ndarray, inbox: dict[int, np.ndarray], targets: list[int]) -> dict[int, np.ndarray]:
    """kernel_messages for many factors of one shape at once: tables is factors x states..., inbox position -> factors x states."""
    letters = [chr(98 + k) for k in range(tables.ndim - 1)]
    out = {}
    for t in targets:
        others = {k: m for k, m in inbox.items() if k != t}
        spec = ",".join([f"a{''.join(letters)}", *(f"a{letters[k]}" for k in others)])
        out[t] = np.einsum(f"{spec}->a{letters[t]}", tables, *others.values(), optimize=True)
    return out


def solve_tree(cards: dict[int, int], factors: dict[int, tuple[list[int], np.ndarray]], evidence: dict[int, int] | None = None, log: bool = True) -> dict:
    """Two sweeps over each component, rooted at its smallest factor: every edge carries one message each way.

    Returns p (variable -> marginal), table (factor -> marginal), messages ((factor, variable, direction) -> vector), logz.
    Raises ValueError on a cycle, InconsistentEvidence if the evidence is impossible."""
    evidence = evidence or {}
    at_var: dict[int, list[int]] = defaultdict(list)
    for f, (scope, _) in factors.items():
        for v in scope:
            at_var[v].append(f)
    messages: dict[tuple[int, int, str], np.ndarray] = {}
    scale: dict[tuple[int, int, str], float] = {}
    clamp = {v: np.eye(cards[v])[s] for v, s in evidence.items()}
    done: set[tuple[str, int]] = set()
    logz, p = 0.0, {}

    def unit(x: np.ndarray) -> tuple[np.ndarray, float]:
        total = x.sum()
        if total <= 0:
            raise InconsistentEvidence
        return x / total, float(np.log(total))

    def from_var(v: int, skip: int | None) -> tuple[np.ndarray, float]:
        x, s = clamp.get(v, np.ones(cards[v])).copy(), 0.0
        for f in at_var[v]:
            if f != skip:
                x = x * messages[f, v, "FV"]
                s += scale[f, v, "FV"]
                total = x.sum()
                if 0 < total < 1e-100:  # many factors: before it underflows
                    x, s = x / total, s + float(np.log(total))
        return x, s

    def from_factor(f: int, skip: int | None) -> tuple[np.ndarray, float]:
        scope, table = factors[f]
        inbox = [None if v == skip else messages[f, v, "VF"] for v in scope]
        x = absorb(table, inbox)
        if skip is not None:
            x = x.sum(axis=tuple(k for k, v in enumerate(scope) if v != skip))
        return x, sum(scale[f, v, "VF"] for v in scope if v != skip)

    def send(kind: str, node: int, to: int) -> None:
        x, s = from_factor(node, to) if kind == "F" else from_var(node, to)
        key = (node, to, "FV") if kind == "F" else (to, node, "VF")
        messages[key], extra = unit(x)
        scale[key] = s + extra

    for root in [("F", f) for f in sorted(factors)] + [("V", v) for v in sorted(cards)]:
        if root in done:
            continue
        order, stack = [], [(root, None)]
        done.add(root)
        while stack:
            (kind, node), parent = stack.pop()
            order.append(((kind, node), parent))
            for n in factors[node][0] if kind == "F" else at_var[node]:
                nxt = ("V" if kind == "F" else "F", n)
                if parent is not None and nxt == parent:
                    continue
                if nxt in done:
                    raise ValueError("the graph has a cycle")
                done.add(nxt)
                stack.append((nxt, (kind, node)))
        for (kind, node), parent in reversed(order):
            if parent is not None:
                send(kind, node, parent[1])
        x, s = from_factor(root[1], None) if root[0] == "F" else from_var(root[1], None)
        logz += unit(x)[1] + s
        for (kind, node), parent in order:
            if parent is not None:
                send(parent[0], parent[1], node)
    for v in cards:
        p[v] = unit(from_var(v, None)[0])[0]
    table = {f: unit(from_factor(f, None)[0])[0] for f in factors}
    return {"p": p, "table": table, "messages": messages, "logz": logz}


def chain_posteriors(prior: np.ndarray, transition: np.ndarray, emission: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Filtered and smoothed state probabilities and log-likelihood of one chain; emission: steps x states."""
    steps, states = emission.shape
    ahead, total = np.empty((steps, states)), 0.0
    now = prior
    for t in range(steps):
        now = (now if t == 0 else now @ transition) * emission[t]
        z = now.sum()
        total += np.log(z)
        now = now / z
        ahead[t] = now
    smooth, back = np.empty_like(ahead), np.ones(states)
    for t in range(steps - 1, -1, -1):
        x = ahead[t] * back
        smooth[t] = x / x.sum()
        back = transition @ (emission[t] * back)
        back = back / back.sum()
    return ahead, smooth, float(total)
