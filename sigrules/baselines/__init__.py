"""The methods that bound-pruned mining is compared with."""
