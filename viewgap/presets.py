"""Configuration of the view-gap detector and the settings of the published experiments."""

from __future__ import annotations

from dataclasses import dataclass, replace

# The published best mask ratios, (time %, frequency %), by dataset.
RATIOS = {"SWaT": (25, 40), "SMD": (5, 20), "SMAP": (65, 30), "PSM": (65, 10), "MSL": (55, 40)}
# The published shares of observations flagged, in basis points.
FLAGGED_BP = {"MSL": 90, "PSM": 90, "SMAP": 75, "SMD": 45, "SWaT": 30}
#: Which stand-in takes the settings of which published dataset.
STANDS_FOR = {"plant_daily": "SWaT", "server_hourly": "PSM", "fleet": "SMD", "probe_vectors": "MSL", "labelled_feed": "SMAP"}
#: Synthetic pair: not published, set to their anomaly share.
SYNTHETIC_BP = 500


@dataclass(frozen=True)
class VGDConfig:
    """All settings of a detector. Ratios are integer percents, ``flagged_bp`` basis points."""

    length: int = 100
    window: int = 10
    time_pct: int = 25
    freq_pct: int = 30
    stat: str = "vmr_pop"
    edge: str = "partial"
    time_mask: str = "dispersion"  # dispersion, random, none
    freq_mask: str = "low"  # low, high, random, none
    spectrum: str = "full"  # full, half
    chain: bool = False
    engine: str = "fft"  # fft, loop
    layers: int = 3
    dim: int = 128
    heads: int = 1
    mlp_ratio: int = 1
    views: str = "both"  # both, time, spectrum
    time_encoder: bool = True
    time_decoder: bool = True
    spectrum_decoder: bool = True
    adv: str = "on"  # on, off, off_both, reversed
    schedule: str = "combined"  # combined, alternate
    temperature: float = 1.0
    score: str = "gap"  # gap, reconstruction
    prep: str = "none"  # none, standard, moving_trend
    rate: float = 1e-4
    epochs: int = 1
    batch: int = 64
    flagged_bp: int = 100
    seed: int = 42
    sample_cap: int = 20_000
    dtype: str = "float32"

    def with_(self, **changes) -> "VGDConfig":
        return replace(self, **changes)


def preset(dataset: str, **changes) -> VGDConfig:
    """The published ratios and flagged share for a stand-in dataset."""
    name = STANDS_FOR.get(dataset)
    if name is None:
        return VGDConfig(flagged_bp=SYNTHETIC_BP).with_(**changes)
    time_pct, freq_pct = RATIOS[name]
    return VGDConfig(time_pct=time_pct, freq_pct=freq_pct, flagged_bp=FLAGGED_BP[name]).with_(**changes)


#: Variants of the model ablation.
MODEL_VARIANTS = {
    "no_adversary": {"adv": "off"},
    "reversed_adversary": {"adv": "reversed"},
    "no_spectrum_view": {"views": "time"},
    "no_spectrum_decoder": {"spectrum_decoder": False},
    "no_time_view": {"views": "spectrum"},
    "no_time_encoder": {"time_encoder": False},
    "no_time_decoder": {"time_decoder": False},
}
#: Variants of the mask ablation.
MASK_VARIANTS = {
    "no_time_mask": {"time_mask": "none"},
    "std_time_mask": {"stat": "std"},
    "random_time_mask": {"time_mask": "random"},
    "no_freq_mask": {"freq_mask": "none"},
    "high_freq_mask": {"freq_mask": "high"},
    "random_freq_mask": {"freq_mask": "random"},
}
#: Further options that the experiments vary.
OTHER_VARIANTS = {
    "no_fft": {"engine": "loop"},
    "chained_masks": {"chain": True},
    "half_spectrum": {"spectrum": "half"},
    "alternate_schedule": {"schedule": "alternate"},
    "both_move": {"adv": "off_both"},
    "reconstruction": {"score": "reconstruction"},
    "standardised": {"prep": "standard"},
    "trend_removed": {"prep": "moving_trend"},
}
