"""The methods: cleaning, latent space, forest, probing, baselines, measures."""
