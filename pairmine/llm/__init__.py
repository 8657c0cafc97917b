"""Training-data operators: ten corpus stages that stand beside the pattern miner."""
