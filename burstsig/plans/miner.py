"""The miner end to end (A20 to A22): samples to one signature for each application."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import bursts as B
from ..operators import grid as G
from ..operators import signature as S
from ..operators.preprocess import STEPS, prepare
from ..operators.wavelet import approx
from .tables import stash


@dataclass(frozen=True)
class MinerConfig:
    """All parameters; the defaults are the method's own where it states them."""

    steps: tuple[str, ...] = STEPS
    step_s: float = 2.0
    family: str = "dmey"
    level: int = 2
    min_crest: float = 1.0
    which: str = "average"
    support: str = "resample"
    n_w: int = 5
    n_h: int = 5
    h: tuple[float, float] = (0.05, 0.25)
    single: tuple[float, float] | None = None
    density: str = "samples"
    gamma: float = 0.5
    kappa: float = 0.9
    shape: int = 8
    overlap: str = "greedy"
    rule: str | None = "nearest"
    peers: str = "all"
    divisor: str = "selected"
    lof_options: dict = field(default_factory=dict)
    guard: float | None = 0.10

    @classmethod
    def refine_only(cls, **k) -> MinerConfig:
        """The miner without preprocessing: refinement, and cropping to one length."""
        return cls(steps=("refine",), **k)


@dataclass
class Mined:
    clean: DataFrame
    bursts: DataFrame
    points: DataFrame
    votes: DataFrame
    chosen: DataFrame
    signature: DataFrame  # app, i, sig
    length: DataFrame  # app, n


def mine(samples: DataFrame, config: MinerConfig | None = None, *, prepared: bool = False) -> Mined:
    """Mine ``samples(app, r, v)``.  Clean samples and bursts are stored once, as later steps read them again; nothing is collected."""
    c = config or MinerConfig()
    clean = samples if prepared else prepare(samples, c.steps, step_s=c.step_s, guard=c.guard, lof_options=c.lof_options)
    clean = stash(clean.select("app", "r", "v"))
    found = stash(B.detect(approx(clean, family=c.family, level=c.level), min_crest=c.min_crest))
    pts = G.points(found, B.reference(found, c.which), c.support)
    placed = stash(G.cells(pts, G.configs(found, n_w=c.n_w, n_h=c.n_h, h=c.h, single=c.single)))
    counts = G.sample_counts(clean)
    dense = G.dense(G.units(placed, c.density), counts, c.gamma)
    members = stash(G.neighbourhoods(dense, placed, counts, kappa=c.kappa, gamma=c.gamma, shape=c.shape))
    votes = stash(G.vote(G.resolve(members, kappa=c.kappa, overlap=c.overlap), peers=c.peers, rule=c.rule))
    chosen = G.choose(votes)
    selected = votes.where("sel = 1").join(chosen.select("app", "cfg"), ["app", "cfg"], "left_semi")
    length = clean.groupBy("app").agg(F.max(F.size("v")).cast("long").alias("n"))
    return Mined(clean, found, pts, votes, chosen, S.generate(selected, found, length, divisor=c.divisor), length)
