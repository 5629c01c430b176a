"""Driver-side planning: predicates, size bands, parameters, choice of scheme."""
