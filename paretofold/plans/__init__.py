"""Query planning: overlays, cutoffs, the engine, baselines, laws and the cost ledger."""
