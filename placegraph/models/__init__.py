"""Small trainable encoders, the full model, its ablations and the comparison baselines."""
