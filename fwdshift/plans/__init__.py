"""The three stages as plans: routing fixpoint, packet-class model, property sweeps; baselines and failures."""
