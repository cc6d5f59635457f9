"""Where metadata and blocks are kept, and the inputs of the experiments."""
