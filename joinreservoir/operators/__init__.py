"""Methods on join indexes: weights, prefix tables, access by number, reservoirs, maintenance, baselines."""
