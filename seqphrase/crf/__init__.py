"""Linear-chain models: templates, batch kernels, distributed training, decoding on Spark."""
