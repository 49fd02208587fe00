"""Sources, sinks and the populations of the experiments."""
