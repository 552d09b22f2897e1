"""Cutting an annotated plan at its exchanges, and running the stages natively, over spans, or in an embedded engine."""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import TStream
from ..operators.spans import by_time
from .annotate import reach
from .local import LocalEngine
from .tplan import NONE, TIME, Node, walk


@dataclass
class Stage:
    """root: a plan over the stage's inputs (sources named like them); inputs: sources or other stages; key: None, columns or TIME."""

    name: str
    root: Node
    inputs: dict[str, str]
    key: frozenset | str | None


def make_stages(plan: Node) -> list[Stage]:
    """From the root down, each part between exchanges is a stage; those that end in it must have one key.  Inputs come first."""
    done: list[Stage] = []
    names: dict[int, str] = {}

    def cut(root: Node) -> str:
        if id(root) in names:
            return names[id(root)]
        inputs: dict[str, str] = {}
        keys: list = []
        copies: dict[int, Node] = {}

        def copy(n: Node) -> Node:
            if id(n) in copies:
                return copies[id(n)]
            if n.op == "exchange":
                keys.append(n.args["key"])
                below = n.inputs[0]
                label = f"in{len(inputs)}"
                inputs[label] = below.args["name"] if below.op == "source" else cut(below)
                out = Node("source", args={"name": label})
            elif n.op == "source":
                label = f"in{len(inputs)}"
                inputs[label] = n.args["name"]
                keys.append(None)
                out = Node("source", args={"name": label})
            else:
                out = n.with_inputs(*(copy(i) for i in n.inputs))
            copies[id(n)] = out
            return out

        top = copy(root)
        if len({k if k is None or isinstance(k, str) else tuple(sorted(k)) for k in keys}) > 1:
            raise ValueError(f"the inputs of a stage come by different keys: {keys}")
        name = f"stage{len(done)}"
        names[id(root)] = name
        done.append(Stage(name, top, inputs, keys[0] if keys else None))
        return name

    cut(plan)
    return done


def lower(node: Node, streams: dict[str, TStream]) -> TStream:
    """A plan without exchanges on DataFrames."""
    done: dict[int, TStream] = {}

    def run(n: Node) -> TStream:
        if id(n) in done:
            return done[id(n)]
        ins = [run(i) for i in n.inputs]
        a = n.args
        if n.op == "source":
            out = streams[a["name"]]
        elif n.op == "where":
            out = ins[0].where(a["condition"])
        elif n.op == "select":
            out = ins[0].select(*(F.expr(c).alias(c.split(" as ")[-1].strip()) if " as " not in c else F.expr(c) for c in a["columns"]), *([c for c in ("span_id",) if c in ins[0].df.columns]))
        elif n.op == "window":
            out = ins[0].window(a["w"])
        elif n.op == "hop":
            out = ins[0].hop(a["h"], a["w"])
        elif n.op == "shift":
            out = ins[0].shift(a["dl"], a["dr"])
        elif n.op == "forever":
            out = ins[0].forever()
        elif n.op == "count":
            s = TStream(ins[0].df, (*ins[0].keys, *n.keys), ins[0].width).count(a["name"])
            out = TStream(s.df, ins[0].keys)
        elif n.op == "agg":
            s = TStream(ins[0].df, (*ins[0].keys, *n.keys), ins[0].width).agg(**a["parts"])
            out = TStream(s.df, ins[0].keys)
        elif n.op == "until_next":
            out = ins[0].until_next(*n.keys)
        elif n.op == "as_of":
            out = ins[0].as_of(ins[1], list(n.keys), list(a["columns"]))
        elif n.op == "union":
            out = ins[0].union(*ins[1:])
        elif n.op == "join":
            out = ins[0].tjoin(ins[1], list(n.keys), a["where"], a["mode"])
        elif n.op in ("anti", "semi"):
            right = TStream(ins[1].df.select(*ins[1].keys, *n.keys, "le", "re"), ins[1].keys)
            out = (ins[0].tanti if n.op == "anti" else ins[0].tsemi)(right, list(n.keys))
        elif n.op == "udo":
            s = TStream(ins[0].df, (*ins[0].keys, *n.keys), ins[0].width).udo(a["fn"], a["schema"], a["hop"], a["window"])
            out = TStream(s.df, ins[0].keys)
        else:
            raise ValueError(n.op)
        done[id(n)] = out
        return out

    return run(node)


def _embedded(stage: Stage, inputs: dict[str, TStream], buckets: int, schema) -> TStream:
    """Rows of a hash bucket of the key run through the single-node engine in one task, one bucket for each."""
    tags = sorted(inputs)
    parts = [inputs[t].df.withColumn("source_tag", F.lit(t)) for t in tags]
    both = parts[0]
    for p in parts[1:]:
        both = both.unionByName(p, allowMissingColumns=True)
    keys = sorted(stage.key) if stage.key else []
    bucket = F.pmod(F.xxhash64(*[F.col(k) for k in keys]), F.lit(buckets)) if keys else F.lit(0)
    columns = {t: inputs[t].df.columns for t in tags}
    names = [f.name for f in schema]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        own = {t: pdf.loc[pdf.source_tag == t, columns[t]].to_dict("records") for t in tags}
        return pd.DataFrame(list(LocalEngine(stage.root).run(own)), columns=names)

    return TStream(both.withColumn("bucket", bucket).groupBy("bucket").applyInPandas(run, schema))


def run_stages(stages: list[Stage], sources: dict[str, TStream], embedded: bool = False, partitions: int | None = None, span: int | None = None, buckets: int = 64) -> TStream:
    """Stages in order; each input is dealt by the stage's key and the sub-plan runs on it without a further exchange."""
    made: dict[str, TStream] = dict(sources)
    for st in stages:
        ins = {label: made[name] for label, name in st.inputs.items()}
        if st.key == TIME:
            if (far := reach(st.root)) is None:
                raise ValueError("a stage without a bound on its look-back can't run on spans")
            back, ahead = (int(x) for x in far)
            labels = list(ins)
            rows = "stitch" if any(n.op in ("count", "agg") for n in walk(st.root)) else "whole"
            made[st.name] = by_time([ins[x] for x in labels], span or max(back + ahead, 1), back, lambda *s, labels=labels, st=st: lower(st.root, dict(zip(labels, s, strict=True))), ahead=ahead, rows=rows)
        elif embedded and st.key is not None:
            made[st.name] = _embedded(st, ins, buckets, lower(st.root, ins).df.schema)
        else:
            if st.key is not None and st.key != NONE:
                cols = sorted(st.key)
                ins = {x: TStream(s.df.repartition(partitions, *cols) if partitions else s.df.repartition(*cols), s.keys, s.width) for x, s in ins.items()}
            elif st.key == NONE:
                ins = {x: TStream(s.df.coalesce(1), s.keys, s.width) for x, s in ins.items()}
            made[st.name] = lower(st.root, ins)
    return made[stages[-1].name]


def run_plan(plan: Node, sources: dict[str, DataFrame | TStream], **kw) -> TStream:
    return run_stages(make_stages(plan), {n: s if isinstance(s, TStream) else TStream.points(s, "time") for n, s in sources.items()}, **kw)
