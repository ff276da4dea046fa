"""Run the experiments and write their tables as Markdown.

    python -m viewgap.plans.run_all SF_DIR OUT.md [--full] [NAME ...]
"""

from __future__ import annotations

import sys
import time

from viewgap import metrics, session
from viewgap.plans import experiments as X
from viewgap.plans import models as M
from viewgap.presets import MASK_VARIANTS, MODEL_VARIANTS, OTHER_VARIANTS
from viewgap.session import keep



def studies(config) -> dict:
    """Each experiment as a function of (spark, sf_dir); ``config`` sets the networks of all of them."""
    compared: dict = {}

    def comparison(s, d):
        # written once, read by the average too
        if d not in compared:
            compared[d] = keep(X.main_comparison(s, d, config=config))
        return compared[d]

    return {
        "main_comparison": comparison,
        "macro_average": lambda s, d: metrics.macro_average(comparison(s, d)),
        "synthetic_pair": lambda s, d: X.main_comparison(s, d, X.SYNTHETIC, config=config),
        "ablation_model": lambda s, d: X.ablation(s, d, MODEL_VARIANTS, config=config),
        "ablation_mask": lambda s, d: X.ablation(s, d, MASK_VARIANTS, config=config),
        "ablation_other": lambda s, d: X.ablation(s, d, OTHER_VARIANTS, ("server_hourly",), config),
        **{f"sensitivity_{f}": (lambda s, d, f=f: X.sweep(s, d, f, config)) for f in X.GRIDS},
        "shift_study": lambda s, d: X.shift_study(s, d, config=config),
        "abnormal_bias": X.abnormal_bias,
        "efficiency": lambda s, d: X.efficiency(s, d, config=config),
        "injected_kinds": X.injected_kinds,
        "hypotheses": X.hypotheses,
    }


def markdown(frame) -> str:
    """A frame of a few rows as a table."""
    rows = frame.collect()
    head = "| " + " | ".join(frame.columns) + " |\n|" + "---|" * len(frame.columns)
    cell = lambda v: f"{v:.4g}" if isinstance(v, float) else str(v)
    return "\n".join([head, *("| " + " | ".join(cell(v) for v in r) + " |" for r in sorted(rows, key=str))])


def main(args: list[str]) -> None:
    full = "--full" in args
    args = [a for a in args if a != "--full"]
    sf_dir, out, wanted = args[0], args[1], args[2:]
    spark = session.build("experiments", **{"spark.driver.memory": "8g", "spark.sql.shuffle.partitions": "8", "spark.ui.enabled": "false"})
    spark.sparkContext.setLogLevel("ERROR")
    found = studies(X.full if full else M.small)
    with open(out, "w") as file:
        file.write(f"# Experiments on stand-ins\n\nTables at `{sf_dir}`; {'published' if full else 'small'} networks, flagged shares as published for the dataset that a stand-in stands for (5 % on the synthetic pair). None of these figures reproduces a published one.\n")
        for name in wanted or found:
            begin = time.time()
            try:
                text = markdown(found[name](spark, sf_dir))
            except Exception as e:  # a failed study is reported, the others go on
                text = f"failed: {type(e).__name__}: {str(e)[:300]}"
            file.write(f"\n## {name}\n\n{text}\n\n{time.time() - begin:.0f} s\n")
            file.flush()
            spark.catalog.clearCache()


if __name__ == "__main__":
    main(sys.argv[1:])
