"""The methods: scans in waves, merges in rounds, pairs in bands."""
