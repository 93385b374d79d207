"""Building blocks of plans: placement, skew detection, derived workloads."""
