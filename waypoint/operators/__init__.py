"""Route methods: in-task kernels and the DataFrame plans that feed them."""
