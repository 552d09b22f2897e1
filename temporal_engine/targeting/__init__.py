"""Behavioural targeting as temporal queries: bots, training data, keyword selection, models, scoring, measures."""

from dataclasses import dataclass

from ..functions import micros


@dataclass(frozen=True)
class Profile:
    """Parameters of the pipeline, in microseconds where they are spans."""

    tau: int
    bot_window: int
    bot_hop: int
    t1: int
    t2: int
    d: int
    support: int = 5
    min_nonclick: int = 0


#: As published, and for the sparse events at hand.
PAPER = Profile(micros("6 hours"), micros("6 hours"), micros("15 min"), 100, 100, micros("5 min"))
DENSE = Profile(micros("3 days"), micros("1 day"), micros("15 min"), 3, 5, micros("1 day"))
THETAS = (0.0, 1.28, 1.96, 2.56, 5.12)
