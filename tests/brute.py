"""Plain evaluation of paths over lists of node rows: nested loops, no sharing. An oracle for small documents."""

from boxpath.functions import boxes, intervals
from boxpath.plans import grammar as G


def related(axis, u, w):
    if axis in G.TREE_AXES:
        up = u["parent"] is not None and u["parent"] == w["parent"]
        return {
            "self": u["node_id"] == w["node_id"], "child": w["parent"] == u["node_id"], "parent": w["node_id"] == u["parent"],
            "descendant": w["node_id"] > u["node_id"] and w["post"] < u["post"], "descendant-or-self": w["node_id"] >= u["node_id"] and w["post"] <= u["post"],
            "ancestor": w["node_id"] < u["node_id"] and w["post"] > u["post"], "ancestor-or-self": w["node_id"] <= u["node_id"] and w["post"] >= u["post"],
            "following": w["node_id"] > u["node_id"] and w["post"] > u["post"], "preceding": w["node_id"] < u["node_id"] and w["post"] < u["post"],
            "following-sibling": up and w["sib_pos"] > u["sib_pos"], "preceding-sibling": up and w["sib_pos"] < u["sib_pos"],
        }[axis]
    if not (u["visible"] and w["visible"]):
        return False
    x = intervals.classify(w["x0"], w["x1"], u["x0"], u["x1"])
    y = intervals.classify(-w["y1"], -w["y0"], -u["y1"], -u["y0"])
    return boxes.code(x, y) in boxes.mu(axis)


def tested(step, w):
    if step.test == "node()":
        return True
    if step.test in ("text", "text()"):
        return w["kind"] == "text"
    if step.test == "*":
        return w["kind"] in (("element", "text") if step.axis not in G.TREE_AXES else ("element",))
    return w["kind"] == "element" and w["label"] == step.test


EDGE = {"N": lambda w: w["y0"], "S": lambda w: -w["y1"], "W": lambda w: w["x0"], "E": lambda w: -w["x1"]}


def context_of(step, rows):
    order = sorted(rows, key=lambda w: w["node_id"], reverse=step.axis in G.REVERSE_AXES)
    out = {}
    for i, w in enumerate(order):
        c = {"position": i + 1, "last": len(order)}
        for side, edge in EDGE.items():
            layers = sorted({edge(v) for v in rows if v["visible"]})
            c[f"posFrom{side}"] = layers.index(edge(w)) + 1 if w["visible"] else None
            c[f"lastFrom{side}"] = len(layers)
        out[w["node_id"]] = c
    return out


def paths(nodes, tree, start):
    if isinstance(tree, G.Union):
        return sorted({i for p in tree.paths for i in paths(nodes, p, start)})
    now = [0] if tree.absolute else list(start)
    for step in tree.steps:
        found = set()
        for u in now:
            rows = [w for w in nodes if related(step.axis, nodes[u], w) and tested(step, w)]
            for p in step.predicates:
                context = context_of(step, rows)
                rows = [w for w in rows if truth(nodes, p, w, context[w["node_id"]])]
            found |= {w["node_id"] for w in rows}
        now = sorted(found)
    return now


def truth(nodes, p, w, c):
    v = value(nodes, p, w, c)
    if isinstance(v, float) and not isinstance(v, bool):
        return v == c["position"]
    return bool(v)


def value(nodes, t, w, c):
    if isinstance(t, G.Number):
        return float(t.value)
    if isinstance(t, (G.Path, G.Union)):
        return bool(paths(nodes, t, [w["node_id"]]))
    if isinstance(t, G.Binary):
        a, b = value(nodes, t.left, w, c), value(nodes, t.right, w, c)
        if t.op in ("and", "or"):
            return (a and b) if t.op == "and" else (a or b)
        if a is None or b is None:
            return False
        return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "+": a + b, "-": a - b, "*": a * b, "mod": a % b if b else 0}[t.op]
    if t.name == "not":
        return not value(nodes, t.args[0], w, c)
    if t.name == "count":
        return float(len(paths(nodes, t.args[0], [w["node_id"]])))
    v = c[t.name]
    return None if v is None else float(v)
