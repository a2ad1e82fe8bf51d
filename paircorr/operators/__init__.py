"""The methods: exact counting, two passes, one pass, their baselines and measures."""
