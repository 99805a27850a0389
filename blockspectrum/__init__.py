"""blockspectrum: fixed-rate lossy block-spectrum compression of tensors held in Spark DataFrames."""
