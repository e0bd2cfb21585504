"""Whole methods: configuration, round optimizer, sketch methods and baselines."""
