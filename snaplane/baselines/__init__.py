"""The ways of running an algorithm that the aligned way is compared with."""
