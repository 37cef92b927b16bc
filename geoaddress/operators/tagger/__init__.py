"""Taggers of address components: rules, a hidden Markov model, and a linear-chain CRF over two encoders."""
