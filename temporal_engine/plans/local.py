"""A single-node engine for the same plans: small, ordered and obvious.  It runs inside tasks, on histories and on the events
that a live key holds, and serves as a referee.  Selected columns are names or whole numbers."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd

from ..operators.lifetimes import END
from .tplan import Node

Row = dict


def _test(condition: str, rows: list[Row]) -> list[Row]:
    if not rows:
        return []
    text = re.sub(r"(?<![<>!=])=(?!=)", "==", condition.replace("<>", "!="))
    text = re.sub(r"\bAND\b", "and", re.sub(r"\bOR\b", "or", text, flags=re.I), flags=re.I)
    keep = pd.DataFrame(rows).eval(text)
    return [r for r, k in zip(rows, keep, strict=True) if k]


def _variance(v: list) -> float:
    mean = sum(v) / len(v)
    return sum(x * x for x in v) / len(v) - mean * mean


_FUNCTIONS = {
    "count": len,
    "sum": lambda v: float(sum(v)),
    "avg": lambda v: sum(v) / len(v) if v else None,
    "var": _variance,
    "min": lambda v: min(v, default=None),
    "max": lambda v: max(v, default=None),
    "distinct": lambda v: len(set(v)),
    "collect": sorted,
}


class LocalEngine:
    def __init__(self, plan: Node):
        self.plan = plan

    def run(self, inputs: dict[str, list[Row]]) -> Iterator[Row]:
        """Events (dicts with le and re) of each source -> events of the result, by le."""
        done: dict[int, list[Row]] = {}

        def at(n: Node) -> list[Row]:
            if id(n) not in done:
                done[id(n)] = self._step(n, [at(i) for i in n.inputs], inputs)
            return done[id(n)]

        yield from sorted(at(self.plan), key=lambda r: (r["le"], r["re"]))

    def _step(self, n: Node, ins: list[list[Row]], inputs: dict[str, list[Row]]) -> list[Row]:
        a = n.args
        if n.op == "source":
            return inputs[a["name"]]
        if n.op == "exchange":
            return ins[0]
        rows = ins[0]
        if n.op == "where":
            return _test(a["condition"], rows)
        if n.op == "select":
            pairs = [tuple(x.strip() for x in (c.split(" as ") * 2)[:2]) for c in a["columns"]]
            return [{to: int(of) if of.isdigit() else r[of] for of, to in pairs} | {"le": r["le"], "re": r["re"]} for r in rows]
        if n.op == "window":
            return [r | {"re": r["le"] + a["w"]} for r in rows]
        if n.op == "hop":
            end = lambda t: (t // a["h"] + 1) * a["h"]
            return [x for r in rows if (x := r | {"le": end(r["le"]), "re": end(r["le"] + a["w"])})["le"] < x["re"]]
        if n.op == "shift":
            return [x for r in rows if (x := r | {"le": r["le"] + a["dl"], "re": r["re"] + a["dr"]})["le"] < x["re"]]
        if n.op == "forever":
            return [r | {"re": END} for r in rows]
        if n.op == "union":
            return [r for part in ins for r in part]
        if n.op == "count":
            return self._count(rows, n.keys, a["name"])
        key = lambda r: tuple(r[k] for k in n.keys)
        if n.op == "agg":
            return self._aggregate(rows, n.keys, a["parts"])
        if n.op == "udo":
            return self._reports(rows, n)
        if n.op == "until_next":
            times: dict[tuple, list[int]] = {}
            for r in rows:
                times.setdefault(key(r), []).append(r["le"])
            return [r | {"re": min((t for t in times[key(r)] if t > r["le"]), default=END)} for r in rows]
        right: dict[tuple, list[Row]] = {}
        for r in ins[1] if len(ins) > 1 else []:
            right.setdefault(key(r), []).append(r)
        if n.op in ("anti", "semi"):
            hit = lambda r: any(x["le"] <= r["le"] < x["re"] for x in right.get(key(r), ()))
            return [r for r in rows if hit(r) == (n.op == "semi")]
        if n.op == "as_of":
            out = []
            for r in rows:
                begun = [x for x in right.get(key(r), ()) if x["le"] <= r["le"]]
                last = max(begun, key=lambda x: x["le"], default=None)
                out.append(r | {c: last[c] if last and r["le"] < last["re"] else None for c in a["columns"]})
            return out
        if n.op == "join":
            out = []
            for r in rows:
                for x in right.get(key(r), ()):
                    if a["mode"] == "point":
                        if x["le"] <= r["le"] < x["re"]:
                            out.append(x | r)
                    elif r["le"] < x["re"] and x["le"] < r["re"]:
                        out.append(x | r | {"le": max(r["le"], x["le"]), "re": min(r["re"], x["re"])})
            return _test(a["where"], out) if a["where"] else out
        raise ValueError(n.op)

    @staticmethod
    def _aggregate(rows: list[Row], keys: tuple[str, ...], parts: dict[str, tuple[str, str]]) -> list[Row]:
        """Each snapshot by a look at all its events."""
        groups: dict[tuple, list[Row]] = {}
        for r in rows:
            groups.setdefault(tuple(r[k] for k in keys), []).append(r)
        out = []
        for g, own in groups.items():
            times = sorted({t for r in own for t in (r["le"], r["re"])})
            for t, after in zip(times, times[1:], strict=False):
                live = [r for r in own if r["le"] <= t < r["re"]]
                if live:
                    made = {name: _FUNCTIONS[f]([r[c] for r in live if r[c] is not None]) for name, (f, c) in parts.items()}
                    out.append(dict(zip(keys, g, strict=True)) | {"le": t, "re": after} | made)
        return out

    @staticmethod
    def _reports(rows: list[Row], n: Node) -> list[Row]:
        """The user's function on each key's window at each report."""
        a, dealt = n.args, {}
        for r in rows:
            end = (r["le"] // a["hop"] + 1) * a["hop"]
            while end <= r["le"] + a["window"]:
                dealt.setdefault((tuple(r[k] for k in n.keys), end), []).append(r)
                end += a["hop"]
        out = []
        for (g, end), own in dealt.items():
            frame = a["fn"](pd.DataFrame(own).sort_values("le", kind="stable"))
            out += [dict(zip(n.keys, g, strict=True)) | x | {"le": end, "re": end + a["hop"]} for x in frame.to_dict("records")]
        return out

    @staticmethod
    def _count(rows: list[Row], keys: tuple[str, ...], name: str) -> list[Row]:
        change: dict[tuple, dict[int, int]] = {}
        for r in rows:
            c = change.setdefault(tuple(r[k] for k in keys), {})
            c[r["le"]] = c.get(r["le"], 0) + 1
            c[r["re"]] = c.get(r["re"], 0) - 1
        out = []
        for g, c in change.items():
            times, live = sorted(c), 0
            for t, after in zip(times, times[1:], strict=False):
                live += c[t]
                if live > 0:
                    out.append(dict(zip(keys, g, strict=True)) | {"le": t, "re": after, name: live})
        return out
