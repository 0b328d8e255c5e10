"""Methods on series: kernels, landmarks, representations and the tasks on them."""
