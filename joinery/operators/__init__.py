"""The methods: inheritance, importance, lists, scoring, top-K completion, baselines, measures, interaction."""
