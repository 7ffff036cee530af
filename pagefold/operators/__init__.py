"""The methods: local stage, collective reduction, references, restart, baselines, measures."""
