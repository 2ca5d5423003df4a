"""The methods: supports, search, binning, store, scores, contrasts, baselines, measures."""
