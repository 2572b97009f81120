"""All options, as one tree of frozen values."""

from __future__ import annotations

from dataclasses import dataclass, field, replace


@dataclass(frozen=True)
class SmoothingPriors:
    """Weights of the base measures: tokens back off to spellings, bigrams to characters, characters to a flat share."""

    alpha: float = 1.0
    beta: float = 1.0
    gamma: float = 1.0


@dataclass(frozen=True)
class LatticeOptions:
    max_len: int = 8
    boundary: str = "whitespace"  # or none


@dataclass(frozen=True)
class ModelOptions:
    bigram_scope: str = "token"  # or sentence
    update_bigrams: bool = True
    char_base: str = "one_over_total"  # or one_over_types
    end_symbol: bool = False


@dataclass(frozen=True)
class InitOptions:
    kind: str = "sp"  # dictionary cut, or unsp: unsupervised
    dictionary: str = "whitespace"  # longest_match, dictionary_path
    strict_retokenize: bool = False
    seed_cut: str = "characters"  # whitespace, random, whole_chunk
    epochs: int = 500


@dataclass(frozen=True)
class GibbsOptions:
    mode: str = "minibatch"  # sequential, collapsed
    batches: int = 16


@dataclass(frozen=True)
class NetOptions:
    encoder: str = "recurrent"  # averaging
    d_token: int = 512
    d_char: int = 128
    d_sentence: int = 1024


@dataclass(frozen=True)
class CacheOptions:
    size: int = 8000
    policy: str = "lru"  # fifo


@dataclass(frozen=True)
class SubwordOptions:
    vocab_size: int = 8000
    kind: str = "unigram"  # byte_pair
    theta: float = 1.0
    nbest: int | None = None


@dataclass(frozen=True)
class TrainOptions:
    option: str = "train"  # samp, nosamp
    epochs: int = 30
    runs: int = 5
    dropout: float = 0.5
    batch_size: int = 64
    lr: float = 1e-3
    clip: float = 5.0
    seed: int = 0


@dataclass(frozen=True)
class Config:
    priors: SmoothingPriors = field(default_factory=SmoothingPriors)
    lattice: LatticeOptions = field(default_factory=LatticeOptions)
    lm: ModelOptions = field(default_factory=ModelOptions)
    init: InitOptions = field(default_factory=InitOptions)
    gibbs: GibbsOptions = field(default_factory=GibbsOptions)
    net: NetOptions = field(default_factory=NetOptions)
    cache: CacheOptions = field(default_factory=CacheOptions)
    subword: SubwordOptions = field(default_factory=SubwordOptions)
    train: TrainOptions = field(default_factory=TrainOptions)
    eval_cut: str = "best"  # sample, for diagnosis
    eval_lm: str = "updated"  # initial

    def with_(self, **parts: dict) -> Config:
        """A copy with single options changed: config.with_(train={"epochs": 3}, cache={"size": 200})."""
        return replace(self, **{k: replace(getattr(self, k), **v) if isinstance(v, dict) else v for k, v in parts.items()})


def small() -> Config:
    """Sizes for tests and small tables."""
    return Config().with_(net={"d_token": 16, "d_char": 8, "d_sentence": 32}, cache={"size": 500}, init={"epochs": 5}, train={"epochs": 3, "runs": 2, "lr": 0.02}, subword={"vocab_size": 500}, gibbs={"batches": 4})


def from_dict(values: dict) -> Config:
    """The config whose dataclasses.asdict() the values are."""
    kinds = {"priors": SmoothingPriors, "lattice": LatticeOptions, "lm": ModelOptions, "init": InitOptions, "gibbs": GibbsOptions, "net": NetOptions, "cache": CacheOptions, "subword": SubwordOptions, "train": TrainOptions}
    return Config(**{k: kinds[k](**v) if k in kinds else v for k, v in values.items()})
