"""The cube methods: factorized cubing, its variants and the baselines."""
