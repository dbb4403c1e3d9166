"""Privacy: noise, amplification by sampling, and a functional model of two-server sharing (not a cryptographic protocol)."""
