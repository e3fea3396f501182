"""The five samplers: mixture, Lasso, hidden Markov model, topics, imputation."""
