"""The methods: counts, entropies, thresholds, code lengths, refinement, baselines, accuracy."""
