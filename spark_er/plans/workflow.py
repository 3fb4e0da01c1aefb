"""Workflow definitions: inputs, blocking, matching, and jobs around them. JSON in and out."""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import asdict, dataclass, field

from spark_er.functions import keys as _keys  # noqa: F401  registers the generators
from spark_er.functions import similarity as _similarity  # noqa: F401
from spark_er.functions import tfidf as _tfidf  # noqa: F401
from spark_er.functions.similarity import Matcher
from spark_er.operators import balancing as _balancing  # noqa: F401
from spark_er.operators import blocking as _blocking  # noqa: F401
from spark_er.operators import decision as _decision  # noqa: F401
from spark_er.operators import multipass as _multipass  # noqa: F401
from spark_er.operators import neighborhood as _neighborhood  # noqa: F401
from spark_er.plans.registry import check_parameters, find


BUILT_IN_BLOCKING = ("standard", "multipass", "neighborhood", "cartesian")
BUILT_IN_BALANCE = ("none", "split", "adaptive", "pair_range")
BALANCED = {"standard": set(BUILT_IN_BALANCE), "multipass": {"split", "adaptive"}}


class WorkflowError(ValueError):
    """A definition that cannot be planned."""


@dataclass(frozen=True)
class Source:
    """A table, file or registered view with its id attribute."""

    path: str
    id_col: str
    form: str = "parquet"
    name: str = "R"


@dataclass(frozen=True)
class KeySpec:
    generator: str
    params: dict = field(default_factory=dict)
    right_params: dict | None = None

    def build(self, right: bool = False):
        params = self.right_params if right and self.right_params else self.params
        check_parameters("key", self.generator, params)
        return find("key", self.generator).make(**params)


@dataclass(frozen=True)
class Blocking:
    """Which pairs are compared, and how they are spread.

    ``strategy``: standard, multipass, neighborhood, cartesian, or a component of kind 'blocking' of the user's own, called with
    (entities, key columns, keep=..., right=..., **params). ``balance``: none, split, adaptive or pair_range, or a
    component of kind 'balance', called with (entities, key column, reducers, keep=...). Several keys can be
    split by 'split' or 'adaptive'. Rank buckets of a neighborhood are equal by themselves, so it takes no balance.
    """

    strategy: str
    keys: tuple[KeySpec, ...] = ()
    balance: str | None = None
    params: dict = field(default_factory=dict)


@dataclass(frozen=True)
class Matching:
    """Matchers with a threshold, or with a learner and training pairs (left_id, right_id, label)."""

    matchers: tuple[Matcher, ...]
    threshold: float | None = None
    learner: str | None = None
    training_path: str | None = None
    params: dict = field(default_factory=dict)


@dataclass(frozen=True)
class StepConfig:
    """Parameters of the generated jobs.

    ``params`` are Spark settings that hold while the jobs run; afterwards the session's own are back.
    """

    reducers: int = 8
    input_partitions: int = 4
    output: str | None = None
    params: dict = field(default_factory=dict)


@dataclass(frozen=True)
class Workflow:
    name: str
    sources: tuple[Source, ...]
    blocking: Blocking
    matching: Matching
    config: StepConfig = StepConfig()
    pre: tuple[Callable, ...] = ()
    post: tuple[Callable, ...] = ()

    def validate(self) -> Workflow:
        if len(self.sources) not in (1, 2):
            raise WorkflowError("one or two sources are needed")
        for k in self.blocking.keys:
            check_parameters("key", k.generator, k.params)
        if self.blocking.strategy != "cartesian" and not self.blocking.keys:
            raise WorkflowError("the blocking has no keys")
        self._check_blocking()
        if not self.matching.matchers:
            raise WorkflowError("there are no matchers")
        if (self.matching.threshold is None) == (self.matching.learner is None):
            raise WorkflowError("give either a threshold or a learner")
        if self.matching.learner and not self.matching.training_path:
            raise WorkflowError("a learner needs training pairs")
        for m in self.matching.matchers:
            check_parameters("matcher", m.metric, m.params)
        return self

    def _check_blocking(self) -> None:
        strategy, balance, two = self.blocking.strategy, self.blocking.balance, len(self.sources) == 2
        if strategy not in BUILT_IN_BLOCKING:
            try:
                find("blocking", strategy)
            except KeyError as e:
                raise WorkflowError(f"blocking strategy {strategy!r}") from e
        if balance is None:
            return
        if strategy not in BALANCED:
            raise WorkflowError(f"balancing does not go with {strategy} blocking")
        if balance in BUILT_IN_BALANCE:
            if balance not in BALANCED[strategy]:
                raise WorkflowError(f"{strategy} blocking is balanced by {sorted(BALANCED[strategy])}, not {balance!r}")
            return
        try:
            find("balance", balance)
        except KeyError as e:
            raise WorkflowError(f"balance {balance!r}") from e
        if two or strategy != "standard":
            raise WorkflowError("a balance of the user's own goes with standard blocking of one source")

    def to_json(self) -> str:
        """The definition without its jobs before and after, which are code."""
        return json.dumps({k: v for k, v in asdict(self).items() if k not in ("pre", "post")}, indent=1)

    @classmethod
    def from_json(cls, text: str, pre: tuple[Callable, ...] = (), post: tuple[Callable, ...] = ()) -> Workflow:
        d = json.loads(text)
        blocking = d["blocking"]
        matching = d["matching"]
        return cls(
            d["name"], tuple(Source(**s) for s in d["sources"]),
            Blocking(blocking["strategy"], tuple(KeySpec(**k) for k in blocking["keys"]), blocking["balance"], blocking["params"]),
            Matching(tuple(Matcher(**m) for m in matching["matchers"]), matching["threshold"], matching["learner"], matching["training_path"], matching["params"]),
            StepConfig(**d["config"]), pre, post,
        )
