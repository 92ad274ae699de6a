"""Ways to run one scan: sequential kernels, hop rounds, time blocks, slices, levels, block summaries."""
